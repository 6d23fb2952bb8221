"""N-gram Jaccard join by parity sketches.

A document's set is its distinct five-word shingles, as 64-bit hashes. The hash space is cut into k equal parts and
every part keeps the parity (XOR) of the hashes that fall into it. One shingle that only one of two sets holds changes
one part, so the number of unequal parts is a lower bound of the symmetric difference; a one-bit parity per part gives
the bit sketch whose Hamming distance is that bound, a 64-bit parity per part gives keys for the pigeonhole join.
Two sets a <= b with 100|A&B| >= 75|A|B| differ in at most d = (a + b) // 7 shingles; if a document has more than
d(a) = (a + 4a // 3) // 7 parts that are not empty, one of them equals its partner's. k depends on the size band of
the smaller set; a larger set joins with every band that may hold smaller partners (two at most).

Exactness without all pairs: sets that are equal are one node. In a group of equal part parities, nodes are first
compared with one leader only and linked ones are merged; then only pairs of different components are compared. A
group of more than GROUP nodes in several components is first merged by a spanning forest of its near sketches, verified,
and then dropped for those nodes that keep more than d(a) parts
without such groups; for the other nodes ("needy") it is compared in full, bit sketch against bit sketch.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphfold.llm.common import Scratch, components

WIDTH, NUM, DEN = 5, 75, 100
#: Sets of up to so many shingles use each shingle as its own part.
FINE, FINE_BITS = 48, 40
#: Nodes in a group of equal part parities of which all pairs are listed.
GROUP = 64
#: Rows of one block of a larger group.
BLOCK = 2048

_MULT = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], dtype=np.uint64)
_SHIFT = [np.uint64(x) for x in (30, 27, 31)]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _SHIFT[0])) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _SHIFT[1])) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> _SHIFT[2])


_LOWER = bytes(range(256)).lower()
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_BASE = 0x9E3779B97F4A7C15 | 1
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> list[np.ndarray]:
    """Powers of an odd base modulo 2^64 and of its inverse, at least n of each."""
    if len(_POWERS[0]) < n:
        size = 1 << (n - 1).bit_length()
        for k, base in enumerate((_BASE, pow(_BASE, -1, 2**64))):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            _POWERS[k] = np.cumprod(p, dtype=np.uint64)
    return _POWERS


def _word_hashes(text: str | None) -> np.ndarray:
    """A 64-bit hash of each word, from one running sum of bytes times powers: a word's part of it, moved to the start."""
    if not text:
        return np.zeros(0, np.uint64)
    b = np.frombuffer(text.encode("utf-8", "surrogatepass").translate(_LOWER), np.uint8)
    gap = np.flatnonzero(_SPACE[b])
    ends, starts = np.r_[gap, len(b)], np.r_[0, gap + 1]
    full = ends > starts
    starts, ends = starts[full], ends[full]
    up, down = _powers(len(b) + 1)
    run = np.zeros(len(b) + 1, np.uint64)
    np.cumsum((b + np.uint64(1)) * up[: len(b)], dtype=np.uint64, out=run[1:])
    return _mix((run[ends] - run[starts]) * down[starts])


def shingles(text: str | None) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a text; fewer words than the width: the whole sequence."""
    w = _word_hashes(text)
    n = len(w)
    if not n:
        return w
    if n < WIDTH:
        s = (w * _MULT[:n]).sum(dtype=np.uint64, keepdims=True) + np.uint64(n)
    else:
        m = n - WIDTH + 1
        s = w[:m] * _MULT[0]
        for j in range(1, WIDTH):
            s += w[j : j + m] * _MULT[j]
    s = np.sort(_mix(s))
    return s[np.r_[True, s[1:] != s[:-1]]]


def set_key(s: np.ndarray) -> int:
    return int(np.frombuffer(xxhash.xxh3_64_digest(s.tobytes()), dtype=np.int64)[0])


def most_apart(a: int, b: int | None = None) -> int:
    """The largest symmetric difference of linked sets of these sizes; b: the largest partner's by default."""
    return (a + (a * DEN // NUM if b is None else b)) * (DEN - NUM) // (DEN + NUM)


def _band_ends(longest: int = 40) -> list[tuple[int, int]]:
    """(largest size, bits of k) of the bands: k parts leave more than d(n) of them filled, by 7 standard deviations."""
    ends = [(FINE, FINE_BITS)]
    for bits in range(6, longest):
        k = 1 << bits

        def holds(n: int, k: int = k) -> bool:
            x = n / k
            e = math.exp(-x)
            return k * (1 - e) - 7 * math.sqrt(k * e * max(1 - (1 + x) * e, 0)) > most_apart(n) + 1

        lo, hi = 0, 8 * k
        while hi - lo > 1:  # fills less of what it needs as n grows
            mid = (lo + hi) // 2
            lo, hi = (mid, hi) if holds(mid) else (lo, mid)
        if lo > ends[-1][0]:
            ends.append((lo, bits))
    return ends


_ENDS = _band_ends()


def band_bits(n: int) -> int:
    return next(bits for end, bits in _ENDS if n <= end)


def parities(s: np.ndarray, bits: int) -> np.ndarray:
    """Keys of the parts that are not empty."""
    part = s >> np.uint64(64 - bits)
    first = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
    return _mix(np.bitwise_xor.reduceat(s, first) + part[first] * _MULT[1] + np.uint64(bits * int(_MULT[3]) % 2**64))


def bit_sketch(s: np.ndarray) -> bytes:
    """One parity bit per part, in a power of two of bits, at least four times as many as shingles. Halves XORed give the sketch of half as many."""
    bits = max(6, int(4 * len(s) - 1).bit_length())
    odd = np.bincount((s & np.uint64((1 << bits) - 1)).astype(np.int64), minlength=1 << bits) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


def sketch_distance(x: bytes, y: bytes) -> int:
    a, b = np.frombuffer(x, dtype=np.uint64), np.frombuffer(y, dtype=np.uint64)
    while len(a) > len(b):
        a = a[: len(a) // 2] ^ a[len(a) // 2 :]
    while len(b) > len(a):
        b = b[: len(b) // 2] ^ b[len(b) // 2 :]
    return int(np.bitwise_count(a ^ b).sum())


def _batch(names: list[str], cols: list, types: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(cols, types, strict=True)], names=names)


def _describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        ids, keys, ns, sk = b.column(0), [], [], []
        for t in b.column(1):
            s = shingles(t.as_py())
            ns.append(len(s))
            keys.append(set_key(s) if len(s) else None)
            sk.append(bit_sketch(s) if len(s) else None)
        yield pa.RecordBatch.from_arrays([ids, pa.array(keys, pa.int64()), pa.array(ns, pa.int64()), pa.array(sk, pa.binary())], names=["doc_id", "key", "n", "sketch"])


#: Sets whose parts a task remembers to have emitted; beyond that it starts anew.
EMITTED = 1 << 20
#: Rows of a group of equal part parities that are looked at together.
TOGETHER = 1 << 14


class _Emit:
    """Part keys of every distinct set of a task: sig, key and meta, which packs the size (upper half) and, in the
    document's own band, 1 + how many filled parts it can spare (0 in another band, -1 if it has too few, for which
    another seed has to be taken)."""

    def __init__(self, seed: int):
        self.seed = np.uint64(seed)

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, kinds = ["sig", "key", "meta"], [pa.int64()] * 3
        seen: set[int] = set()
        for b in batches:
            out, held = [], 0
            for t in b.column(0):
                s = shingles(t.as_py())
                if not (n := len(s)) or (key := set_key(s)) in seen:
                    continue
                seen.add(key)
                if self.seed:
                    s = np.sort(_mix(s + self.seed))
                own = band_bits(n)
                for bits in {own, band_bits(-(-n * NUM // DEN))}:
                    sig = parities(s, bits).view(np.int64)
                    spare = (max(len(sig) - most_apart(n), 0) or -1) if bits == own else 0
                    out.append((sig, np.full(len(sig), key), np.full(len(sig), n << 32 | spare & 0xFFFFFFFF)))
                    held += len(sig)
                if held > 200_000:
                    yield _batch(names, [np.concatenate(c) for c in zip(*out, strict=True)], kinds)
                    out, held = [], 0
            if out:
                yield _batch(names, [np.concatenate(c) for c in zip(*out, strict=True)], kinds)
            if len(seen) > EMITTED:
                seen.clear()


def _shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows (sig, key, meta) sorted by sig alone: the nodes of the groups that hold two or more, each with the group's
    leader, its smallest node. Of a group of more than TOGETHER rows it is the smallest of the first so many; a node
    that turns up in several such parts of a group is given as often."""
    names, kinds = ["sig", "key", "n", "spare", "lead", "lead_n"], [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32()]
    rest = [np.zeros(0, np.int64)] * 3
    begun: tuple[int, int, int] | None = None  # sig, leader and its size of a group of which a part is done

    def nodes(cols: list[np.ndarray]) -> pa.RecordBatch | None:
        sig, key, meta = cols
        if not len(sig):
            return None
        same = sig[1:] == sig[:-1]
        own = np.r_[False, same] | np.r_[same, False]
        if begun is not None:
            own |= sig == begun[0]
        sig, key, meta = sig[own], key[own], meta[own]
        if not len(sig):
            return None
        order = np.lexsort((key, sig))
        sig, key, meta = sig[order], key[order], meta[order]
        one = np.r_[True, (sig[1:] != sig[:-1]) | (key[1:] != key[:-1])]
        sig, key, meta = sig[one], key[one], meta[one]
        new = np.r_[True, sig[1:] != sig[:-1]]
        first = np.maximum.accumulate(np.where(new, np.arange(len(sig)), 0))
        n = (meta >> 32).astype(np.int32)
        lead, lead_n = key[first], n[first]
        size = np.diff(np.r_[np.flatnonzero(new), len(sig)])
        keep = np.repeat(size > 1, size)
        if begun is not None and sig[0] == begun[0]:
            at = sig == begun[0]
            lead[at], lead_n[at], keep[at] = begun[1], begun[2], True
        if not keep.any():
            return None
        spare = (meta & 0xFFFFFFFF).astype(np.uint32).view(np.int32)
        return _batch(names, [x[keep] for x in (sig, key, n, spare, lead, lead_n)], kinds)

    for b in batches:
        cols = [np.r_[x, b.column(i).to_numpy(zero_copy_only=False)] for i, x in enumerate(rest)]
        if not len(cols[0]):
            continue
        other = np.flatnonzero(cols[0] != cols[0][-1])
        cut = int(other[-1]) + 1 if len(other) else 0
        if cut and (out := nodes([x[:cut] for x in cols])) is not None:
            yield out
        rest = [x[cut:] for x in cols]
        if begun is not None and len(rest[0]) and begun[0] != rest[0][0]:
            begun = None
        if len(rest[0]) > TOGETHER:
            _, at = np.unique(rest[1], return_index=True)
            rest = [x[at] for x in rest]
            if len(at) > 1 or begun is not None:  # a node alone, however often, waits for another
                if (out := nodes(rest)) is not None:
                    yield out
                if begun is None:
                    begun = int(rest[0][0]), int(rest[1][0]), int(rest[2][0] >> 32)
                rest = [x[:0] for x in rest]
                continue
    if (out := nodes(rest)) is not None:
        yield out


def _cross(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows (sig, key, comp, n) in order of sig, in groups of GROUP at most: pairs of nodes of different components and fitting sizes."""
    rest: list | None = None

    def pairs(cols: list) -> pa.RecordBatch:
        sig, key, comp, n = cols
        found = []
        for step in range(1, GROUP):
            if step >= len(sig):
                break
            a, b = slice(None, -step), slice(step, None)
            near = sig[a] == sig[b]
            if not near.any():
                break
            lo, hi = np.minimum(n[a], n[b]), np.maximum(n[a], n[b])
            ok = near & (comp[a] != comp[b]) & (DEN * lo.astype(np.int64) >= NUM * hi.astype(np.int64))
            found.append((np.minimum(key[a], key[b])[ok], np.maximum(key[a], key[b])[ok]))
        both = np.unique(np.stack([np.concatenate([f[i] for f in found]) for i in (0, 1)]) if found else np.zeros((2, 0), np.int64), axis=1)
        return _batch(["a", "b"], list(both), [pa.int64()] * 2)

    for b in batches:
        cols = [b.column(i).to_numpy(zero_copy_only=False) for i in range(4)]
        if rest is not None:
            cols = [np.r_[x, y] for x, y in zip(rest, cols, strict=True)]
        if not len(cols[0]):
            continue
        tail = int(np.flatnonzero(cols[0] != cols[0][-1])[-1]) + 1 if (cols[0] != cols[0][-1]).any() else 0
        rest = [x[tail:] for x in cols]
        if tail:
            yield pairs([x[:tail] for x in cols])
    if rest is not None:
        yield pairs(rest)


def _spanning(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Places of edges (x, y) between small numbers that connect what all of them connect: in rounds, each component
    takes its first edge to another one, so that at most half remain."""
    lab, taken = np.arange(max(x.max(), y.max()) + 1), []
    while True:
        out = np.flatnonzero(lab[x] != lab[y])
        if not len(out):
            return np.unique(np.concatenate(taken)) if taken else out
        ends = np.r_[lab[x[out]], lab[y[out]]]
        _, first = np.unique(ends, return_index=True)
        edge = out[first % len(out)]
        taken.append(edge)
        while True:
            lo = np.minimum(lab[x[edge]], lab[y[edge]])
            new = lab.copy()
            np.minimum.at(new, lab[x[edge]], lo)
            np.minimum.at(new, lab[y[edge]], lo)
            new = new[lab]
            if (new == lab).all():
                break
            lab = new


class _Hot:
    """Of rows (sig, i, j, key, comp, n, needy, sketch) in order of the first three, one pair of blocks of a large group
    at a time: pairs of a needy node and one of another component whose sketches are near enough. forest: of these only
    as many as connect the components that all of them would connect."""

    def __init__(self, forest: bool):
        self.forest = forest

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return _hot(batches, self.forest)


def _hot(batches: Iterator[pa.RecordBatch], forest: bool) -> Iterator[pa.RecordBatch]:
    held: dict[str, list] = {}
    turn = None

    def pairs() -> pa.RecordBatch | None:
        key, comp, n, needy = (np.array(held[c]) for c in ("key", "comp", "n", "needy"))
        blk = np.array(held["blk"])
        a, b = np.nonzero(needy[:, None] & (comp[:, None] != comp[None, :]) & (DEN * np.minimum.outer(n, n) >= NUM * np.maximum.outer(n, n)))
        if turn[1] != turn[2]:
            other = blk[a] != blk[b]
            a, b = a[other], b[other]
        if not len(a):
            return None
        bits = min(len(x) for x in held["sketch"]) // 8
        sk = np.stack([np.bitwise_xor.reduce(np.frombuffer(x, np.uint64).reshape(-1, bits), axis=0) for x in held["sketch"]])
        most = (n[a] + n[b]) * (DEN - NUM) // (DEN + NUM)
        ok = np.concatenate([np.bitwise_count(sk[a[k : k + 65536]] ^ sk[b[k : k + 65536]]).sum(axis=1, dtype=np.int64) for k in range(0, len(a), 65536)]) <= most
        a, b = a[ok], b[ok]
        if forest and len(a):
            _, small = np.unique(comp, return_inverse=True)
            take = _spanning(small[a], small[b])
            a, b = a[take], b[take]
        x, y = key[a], key[b]
        both = np.unique(np.stack([np.minimum(x, y), np.maximum(x, y)]), axis=1)
        return _batch(["a", "b"], list(both), [pa.int64()] * 2) if both.shape[1] else None

    for batch in batches:
        cols = {c: batch.column(c).to_pylist() if c == "sketch" else batch.column(c).to_numpy(zero_copy_only=False) for c in batch.schema.names}
        at = np.stack([cols[c] for c in ("sig", "i", "j")])
        cuts = [0, *(np.flatnonzero((at[:, 1:] != at[:, :-1]).any(axis=0)) + 1).tolist(), batch.num_rows]
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            if lo == hi:
                continue
            own = tuple(at[:, lo].tolist())
            if own != turn:
                if turn is not None and (out := pairs()) is not None:
                    yield out
                held, turn = {c: [] for c in ("key", "comp", "n", "needy", "sketch", "blk")}, own
            for c in held:
                held[c].extend(cols[c][lo:hi])
    if turn is not None and (out := pairs()) is not None:
        yield out


def _near_sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        na, nb = (b.column(i).to_pylist() for i in (2, 3))
        x, y = (b.column(i).to_pylist() for i in (4, 5))
        keep = [100 * min(p, q) >= 75 * max(p, q) and sketch_distance(s, t) <= most_apart(p, q) for p, q, s, t in zip(na, nb, x, y, strict=True)]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: tuple = (None, None)
    for b in batches:
        a, c = b.column(0).to_pylist(), b.column(1).to_pylist()
        keep = []
        for i, (p, q) in enumerate(zip(a, c, strict=True)):
            if known[0] != p:
                s = shingles(b.column(2)[i].as_py())
                if set_key(s) == p:
                    known = (p, s)
            t = shingles(b.column(3)[i].as_py())
            if known[0] != p or set_key(t) != q:  # another text under the same doc_id
                keep.append(False)
                continue
            s = known[1]
            both = len(np.intersect1d(s, t, assume_unique=True))
            keep.append(DEN * both >= NUM * (len(s) + len(t) - both))
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))


def _links(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, scratch: Scratch) -> DataFrame:
    """The pairs (a, b) of nodes that are linked: sketches first, then the sets of those left."""
    side = lambda c: nodes.select(F.col("key").alias(c), F.col("n").alias(f"n{c}"), F.col("sketch").alias(f"s{c}"))
    near = scratch.cut(pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "na", "nb", "sa", "sb").mapInArrow(_near_sketch, "a long, b long"))
    doc = lambda c: nodes.select(F.col("key").alias(c), F.col("doc").alias(f"d{c}"))
    text = lambda c: docs.select(F.col("doc_id").alias(f"d{c}_"), F.col("text").alias(f"t{c}"))
    at = near.join(doc("a"), "a").join(doc("b"), "b")
    full = at.join(text("a"), F.col("da").eqNullSafe(F.col("da_"))).join(text("b"), F.col("db").eqNullSafe(F.col("db_")))
    return scratch.cut(full.select("a", "b", "ta", "tb").sortWithinPartitions("a").mapInArrow(_verify, "a long, b long"))


def ngram_components(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of docs (doc_id, text, ...).

    Words are runs of anything but ASCII white space, A-Z lower-cased. Null and empty texts and those without words:
    n_shingles 0, linked with nothing, component_id their own doc_id. Equal sets are linked. Rows that repeat a doc_id
    are described one by one. A null doc_id is allowed; it is smallest only where a component has no other."""
    scratch = scratch or Scratch(docs.sparkSession)
    docs = docs.select("doc_id", "text")
    told = scratch.cut(docs.mapInArrow(_describe, "doc_id long, key long, n long, sketch binary"))
    nodes = scratch.cut(
        told.where(F.col("key").isNotNull()).groupBy("key").agg(F.min("doc_id").alias("doc"), F.max("n").cast("int").alias("n"), F.first("sketch").alias("sketch"))
    )
    seed = 0
    while True:
        rows = docs.select("text").mapInArrow(_Emit(seed), "sig long, key long, meta long")
        # one long to sort by, so the sort is by radix
        shared = scratch.cut(rows.repartition("sig").sortWithinPartitions("sig").mapInArrow(_shared, "sig long, key long, n int, spare int, lead long, lead_n int"))
        if not shared.where("spare < 0").limit(1).count():
            break
        scratch.free(shared)
        seed += 1
    scratch.sweep()
    fits = f"{DEN}L * least(n, lead_n) >= {NUM}L * greatest(n, lead_n)"
    best = (
        shared.where(F.col("key") != F.col("lead")).where(fits).groupBy("key", "lead").count()
        .groupBy("key").agg(F.max(F.struct("count", "lead")).alias("m"))
    )
    links = _links(best.select(F.col("m")["lead"].alias("a"), F.col("key").alias("b")), nodes, docs, scratch)
    whole = scratch.cut(components(links, scratch))

    for forest in (True, False):  # merge what large groups connect by a few pairs each; then look at every pair that is left
        part = whole.select(F.col("id").alias("key"), "root")
        placed = shared.select("sig", "key", "n", "spare").join(part, "key", "left").select("sig", "key", "n", "spare", F.coalesce("root", "key").alias("comp"))
        groups = placed.groupBy("sig").agg(F.count("*").alias("size"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi").select("sig", "size")
        open_ = scratch.cut(placed.join(groups.where(F.col("size") > GROUP) if forest else groups, "sig"))
        hot = open_.where(F.col("size") > GROUP)
        needy = hot.where("spare > 0").groupBy("key").agg(F.count("*").alias("in_hot"), F.max("spare").alias("spare")).where("in_hot >= spare").select("key")
        # groups are compared in pairs of blocks, so that none has to fit a task; what leaves one is next to a link
        flagged = hot.join(needy.withColumn("needy", F.lit(True)), "key", "left").join(nodes.select("key", "sketch"), "key")
        blocks = F.ceil(F.col("size") / BLOCK).cast("int")
        turns = flagged.withColumn("blk", F.pmod(F.xxhash64("key"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
        turns = turns.select("sig", F.least("blk", "other").alias("i"), F.greatest("blk", "other").alias("j"), "key", "comp", F.col("n").cast("long").alias("n"), F.coalesce("needy", F.lit(False)).alias("needy"), "sketch", "blk")
        found = turns.repartition("sig", "i", "j").sortWithinPartitions("sig", "i", "j").mapInArrow(_Hot(forest), "a long, b long")
        if not forest:
            cold = open_.where(F.col("size") <= GROUP).select("sig", "key", "comp", "n").repartition("sig").sortWithinPartitions("sig")
            found = found.union(cold.mapInArrow(_cross, "a long, b long"))
        links = links.union(_links(scratch.cut(found.distinct()), nodes, docs, scratch))
        scratch.free(open_)
        whole = scratch.cut(components(links, scratch))
    scratch.free(shared)
    whole = whole.select(F.col("id").alias("key"), "root")
    byroot = nodes.join(whole, "key", "left").select("key", "doc", F.coalesce("root", "key").alias("root"))
    least = byroot.groupBy("root").agg(F.min("doc").alias("component_id"))
    final = byroot.join(least, "root").select("key", "component_id")
    return told.join(final, "key", "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def keep_one(docs: DataFrame) -> DataFrame:
    """docs without those that are linked, directly or not, to one of smaller doc_id; of rows that repeat a doc_id and
    a text, one stays. Texts without words are linked with nothing and stay."""
    scratch = Scratch(docs.sparkSession)
    kept = ngram_components(docs, scratch).where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("kept_")).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("kept_")), "left_semi").dropDuplicates(["doc_id", "text"])
