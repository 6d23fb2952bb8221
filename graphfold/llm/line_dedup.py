"""Fuzzy line dedup by MinHash, in DataFrame functions alone.

A line's shingles are windows of characters (code points): of 5 characters for lines under SHORT, of 8 for lines of
LONG and more; lines between the two have both, so every pair that can be linked has one width in common. A line
shorter than its window is one shingle. Each shingle is hashed once to 64 bits, and nine min-hashes are taken of its
halves, turned by different amounts, under XOR with spread constants. They are the points of the affine plane of order
3, and the bands are all its 12 lines: a pair that agrees in any five min-hashes shares a band. At similarity 0.75 it
does with probability 0.975, at 0.8 with 0.990, at 0.85 with 0.997, at 0.9 with 0.9996 (the sum over all sets of equal
min-hashes), while unrelated lines agree in three min-hashes practically never.

Lines that share a band are candidates: each line first with its most frequent leader (the smallest line of a band
group), which merges copies; then, in groups that still hold several components, in all pairs of different ones. A group
of more than GROUP lines takes rounds of further leaders while these merge components, and then every line outside its main
component meets all lines of other components, in blocks. Every candidate pair first passes a bound by parity sketches
that loses nothing, made once for each line of a group; then it is verified by the exact Jaccard similarity of its
shingle sets, and distributed union-find joins what is linked. Of a component the first line, by (doc_id, position),
stays.

Lines are known by a 64-bit hash: two different lines share one with probability 5e-20 a pair.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphfold.llm.common import Scratch, components

#: Lines under SHORT characters have shingles of WIDTHS[0], lines of LONG and more of WIDTHS[1]; LONG is NUM / DEN of SHORT.
WIDTHS, LONG, SHORT = (5, 8), 72, 96
#: Each min-hash: which half of a shingle's hash it sees, and turned by how many bits.
TURNS = [(0, 0), (1, 0), (0, 8), (1, 8), (0, 16), (1, 16), (0, 24), (1, 24), (0, 4)]
#: Linked: a Jaccard similarity of NUM / DEN or more.
NUM, DEN = 3, 4
#: 64-bit words of the parity sketch of a line's shingles.
WORDS = 16
#: Lines are shingled in pieces of so many characters, so that a long line is no long task, and STEP shingles to a row.
PIECE, STEP = 4096, 8
#: Band groups up to GROUP lines are compared in full; larger ones by leaders, and what they leave in blocks of BLOCK lines.
GROUP, BLOCK = 64, 512
#: Leaders of a large group in a round, each of another component.
LEADS = 8
#: A line that holds more than 1 / SHARE of all lines is hot; there are fewer than SHARE of them.
SHARE = 1000


def _seed(k: int) -> int:
    """Well spread constants: multiples of the golden ratio, as signed 32-bit numbers."""
    x = (k + 1) * 0x9E3779B9 % 2**32
    return x - 2**32 if x >= 2**31 else x


#: Each band: the points (x, slope * x + k) of a line of the plane, or those of one x.
BANDS = [[3 * x + (slope * x + k) % 3 for x in range(3)] for slope in range(3) for k in range(3)] + [[3 * x + y for y in range(3)] for x in range(3)]


def _lines(docs: DataFrame) -> DataFrame:
    """doc_id, th (a hash of the text), pos, line of every line that is not blank."""
    each = docs.select("doc_id", F.xxhash64("text").alias("th"), F.posexplode(F.split("text", "\n", -1)).alias("pos", "line"))
    return each.where(F.length(F.trim("line")) > 0)


def _hash_at(at: str, width: str) -> str:
    """The hash of the shingle that starts at a character of `raw`, four bytes a character."""
    return f"xxhash64(substring(raw, 4 * ({at}) + 1, 4 * ({width})))"


def shingle_set(line: str, width: int) -> str:
    """An expression for the hashes of all shingles of a line."""
    # the bytes are bound once, as an expression inside the inner function would be made anew for every shingle
    # the inner function is interpreted, so it counts in bytes and computes nothing but the hash
    all_ = f"transform(sequence(1, greatest(octet_length(raw) - {4 * width}, 0) + 1, 4), i -> xxhash64(substring(raw, i, {4 * width})))"
    return f"transform(array(encode({line}, 'UTF-32')), raw -> array_distinct({all_}))[0]"


def _widths(n: str) -> str:
    """An expression for the shingle widths of a line of n characters."""
    return f"case when {n} < {LONG} then array({WIDTHS[0]}) when {n} < {SHORT} then array({WIDTHS[0]}, {WIDTHS[1]}) else array({WIDTHS[1]}) end"


def _signs(docs: DataFrame) -> DataFrame:
    """id, width and the min-hashes m0.. of every different line that is not blank, a row for each of its widths."""
    key = ["id", "width"]
    raw = _lines(docs).select(F.xxhash64("line").alias("id"), F.encode("line", "UTF-32").alias("raw"))
    raw = raw.select("*", F.explode(F.expr(_widths("octet_length(raw) div 4"))).alias("width"))
    # pieces overlap by a shingle less a character, so no window is lost
    piece = F.explode(F.expr(f"sequence(0, greatest(octet_length(raw) div 4 - width, 0) div {PIECE})"))
    part = raw.select(*key, "raw", piece.alias("p")).select(*key, F.expr(f"substring(raw, {4 * PIECE} * p + 1, 4 * ({PIECE} + width - 1))").alias("raw"))
    part = part.withColumn("last", F.expr("greatest(octet_length(raw) div 4 - width, 0)"))
    spot = part.select(*key, "raw", "last", F.explode(F.expr(f"sequence(0, last, {STEP})")).alias("i"))
    # a row's surplus windows repeat its line's last one, which changes no minimum
    x = spot.select(*key, *[F.expr(_hash_at(f"least(i + {u}, last)", "width")).alias(f"x{u}") for u in range(STEP)])
    half = []
    for u in range(STEP):
        half += [F.expr(f"cast(shiftright(x{u}, 32) as int)").alias(f"a{u}"), F.expr(f"cast((x{u} & 4294967295L) - 2147483648L as int)").alias(f"b{u}")]
    turn = lambda c, by: f"(shiftleft({c}, {by}) | shiftrightunsigned({c}, {32 - by}))" if by else c
    least = [F.expr(f"min(least({', '.join(f'{turn(f"{'ab'[h]}{u}", by)} ^ {_seed(k)}' for u in range(STEP))}))").alias(f"m{k}") for k, (h, by) in enumerate(TURNS)]
    return x.select(*key, *half).groupBy(*key).agg(*least)


def _keyed(signs: DataFrame) -> DataFrame:
    """id, width, band: a row for every band of every line."""
    band = F.array(*[F.xxhash64(F.lit(b), "width", *[F.col(f"m{k}") for k in points]) for b, points in enumerate(BANDS)])
    return signs.select("id", "width", F.explode(band).alias("band"))


def _near(x: str, y: str) -> Column:
    """Whether two lines are similar in a width that both have."""
    near = []
    for width, own in zip(WIDTHS, (f"greatest(length({x}), length({y})) < {SHORT}", f"least(length({x}), length({y})) >= {LONG}"), strict=True):
        # both sets are made once: an expression that names them more often would make them as often
        test = f"{NUM + DEN} * size(array_intersect(p.a, p.b)) >= {NUM} * (size(p.a) + size(p.b))"
        near.append(f"({own} and transform(array(struct({shingle_set(x, width)} as a, {shingle_set(y, width)} as b)), p -> {test})[0])")
    return F.expr(" or ".join(near))


_SKETCH = [*[f"w{w}" for w in range(WORDS)], "n"]


def _side(rows: DataFrame, c: str, *more: str | Column) -> DataFrame:
    """rows with id and its sketch named for one side of a pair."""
    return rows.select(*more, F.col("id").alias(c), *[F.col(w).alias(f"{c}{w}") for w in _SKETCH])


def _may() -> Column:
    """Whether the sketches of the sides a and b leave it open that they are linked.

    Every unequal parity is a shingle that only one line has, and linked lines differ in at most
    (DEN - NUM) / (DEN + NUM) of the sum of their set sizes."""
    return F.expr(f"{NUM + DEN} * ({' + '.join(f'bit_count(aw{w} ^ bw{w})' for w in range(WORDS))}) <= {DEN - NUM} * (an + bn)")


def _sketches(lines: DataFrame) -> DataFrame:
    """Of lines (id, line): id, width, n, w0..: size and parities of the shingle set for each of a line's widths."""
    short, long = (F.expr(shingle_set("line", w)) for w in WIDTHS)
    wide = lines.select("id", "line", F.explode(F.expr(_widths("length(line)"))).alias("width"))
    sets = wide.select("id", "width", F.when(F.col("width") == WIDTHS[0], short).otherwise(long).alias("x"))
    spot = sets.select("id", "width", "x", F.explode(F.expr(f"sequence(0, size(x) - 1, {STEP})")).alias("i"))
    # past the set's end there are nulls, which mark nothing
    step = spot.select("id", "width", F.expr("size(x)").alias("n"), *[F.expr(f"get(x, i + {u})").alias(f"x{u}") for u in range(STEP)])
    step = step.select("id", "width", "n", *[F.expr(f"x{u} & {WORDS - 1}").alias(f"k{u}") for u in range(STEP)], *[F.expr(f"shiftleft(1L, cast(shiftright(x{u}, 8) & 63 as int))").alias(f"v{u}") for u in range(STEP)])
    marks = [F.bit_xor(F.expr(" ^ ".join(f"if(k{u} = {w}, v{u}, 0L)" for u in range(STEP)))).alias(f"w{w}") for w in range(WORDS)]
    return step.groupBy("id", "width").agg(F.max("n").alias("n"), *marks)


def _fetched(ids: DataFrame, places: DataFrame, docs: DataFrame, scratch: Scratch) -> DataFrame:
    """id, line: the lines themselves, each from its first place."""
    at = scratch.cut(places.join(ids, "id").select("id", F.col("place.doc_id").alias("d"), F.col("place.th").alias("t"), F.col("place.pos").alias("p")))
    here = (F.col("pos") == F.col("p")) & (F.col("th") == F.col("t")) & F.col("doc_id").eqNullSafe(F.col("d"))
    # rows that repeat a document give its lines again
    return scratch.cut(_lines(docs).join(at.hint("shuffle_hash"), here).groupBy("id").agg(F.min("line").alias("line")))


def _linked(pairs: DataFrame, lines: DataFrame, scratch: Scratch) -> DataFrame:
    """Those of the pairs (a, b) whose lines (id, line) are similar."""
    full = pairs.join(lines.select(F.col("id").alias("a"), F.col("line").alias("la")), "a").join(lines.select(F.col("id").alias("b"), F.col("line").alias("lb")), "b")
    return scratch.cut(full.where(_near("la", "lb")).select("a", "b"))


def _open(many: DataFrame, links: DataFrame, scratch: Scratch) -> DataFrame:
    """many (band, width, id) with each line's root and main, the root that most lines of the group have; groups of one component are left out."""
    whole = components(links, scratch)
    placed = scratch.cut(many.join(whole, "id", "left").select("band", "width", "id", F.coalesce("root", "id").alias("root")))
    per = placed.groupBy("band", "root").agg(F.count("*").alias("n"))
    main = per.groupBy("band").agg(F.max(F.struct("n", "root"))["root"].alias("main"), F.count("*").alias("parts")).where("parts > 1")
    return scratch.cut(placed.join(main.select("band", "main"), "band"))


def _rest(open_: DataFrame, sketch: DataFrame) -> DataFrame:
    """All pairs (a, b) that share a large group, have different roots and may be linked.

    One of them is outside the group's main component: such lines meet all lines, block against block, so no task
    gathers a group."""
    size = open_.groupBy("band").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("all_blocks"), F.ceil(F.count(F.when(F.col("root") != F.col("main"), 1)) / BLOCK).cast("int").alias("out_blocks"))
    # a pair that shares several groups is compared in the first of them: `all` is a line's large groups, one a band at most
    all_ = open_.groupBy("id", "width").agg(F.collect_set("band").alias("all"))
    full = open_.join(size, "band").join(sketch, ["id", "width"]).join(all_, ["id", "width"])
    deal = lambda n: F.pmod(F.xxhash64("id"), F.col(n).cast("long")).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    side = lambda rows, c, *more: _side(rows, c, "band", "i", "j", F.col("root").alias(f"r{c}"), F.col("all").alias(f"{c}all"), *more)
    a = side(full.where("root <> main").withColumn("i", deal("out_blocks")).withColumn("j", every("all_blocks")), "a")
    b = side(full.withColumn("j", deal("all_blocks")).withColumn("i", every("out_blocks")), "b", (F.col("root") == F.col("main")).alias("inside"))
    met = a.join(b, ["band", "i", "j"]).where((F.col("ra") != F.col("rb")) & (F.col("inside") | (F.col("a") < F.col("b"))) & _may() & F.expr("band = array_min(array_intersect(aall, ball))"))
    return met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def line_components(docs: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Lines that are not blank (doc_id, th, pos, id), distinct ones (id, place, copies; place is the first
    (doc_id, pos, th)), and those that are linked (id, root). docs: doc_id, text."""
    rows = scratch.cut(_lines(docs).select("doc_id", "th", "pos", F.xxhash64("line").alias("id")))
    places = scratch.cut(rows.groupBy("id").agg(F.min(F.struct("doc_id", "pos", "th")).alias("place"), F.count("*").alias("copies")))
    every = scratch.cut(_signs(docs))
    # dealt out once, for the groups and for their members
    keyed = _keyed(every).repartition("band")
    groups = keyed.groupBy("band").agg(F.min("id").alias("lead"), F.count("*").alias("rows")).where("rows > 1").drop("rows")
    member = scratch.cut(keyed.join(groups.hint("shuffle_hash"), "band").select("band", "width", "id", "lead"))
    scratch.sweep()
    lines = _fetched(member.select("id").distinct(), places, docs, scratch)
    sketch = scratch.cut(_sketches(lines))
    # first a pair for each line: the leader that it meets most often
    best = member.where("id <> lead").groupBy("id", "lead", "width").agg(F.count("*").alias("n")).groupBy("id").agg(F.max(F.struct("n", "lead", "width")).alias("m"))
    best = best.select(F.col("m.lead").alias("a"), F.col("id").alias("b"), F.col("m.width").alias("width"))
    best = best.join(_side(sketch, "a", "width"), ["a", "width"]).join(_side(sketch, "b", "width"), ["b", "width"]).where(_may())
    links = _linked(scratch.cut(best.select("a", "b")), lines, scratch)
    open_ = _open(member.drop("lead"), links, scratch)
    size = open_.groupBy("band").agg(F.count("*").alias("size"))
    few = open_.join(size.where(F.col("size") <= GROUP), "band").join(sketch, ["id", "width"])
    pairs = _side(few.withColumnRenamed("root", "ra"), "a", "band", "ra").join(_side(few.withColumnRenamed("root", "rb"), "b", "band", "rb"), "band").where("a < b and ra <> rb").where(_may())
    links = links.union(_linked(scratch.cut(pairs.select("a", "b").distinct()), lines, scratch))
    large = scratch.cut(open_.join(size.where(F.col("size") > GROUP), "band").select("band", "width", "id"))
    scratch.sweep()
    if large.limit(1).count():
        links = _merged(large, links, sketch, lines, scratch)
    scratch.free(every, member, lines, sketch, open_, large)
    return rows, places, components(links, scratch)


def _merged(many: DataFrame, links: DataFrame, sketch: DataFrame, lines: DataFrame, scratch: Scratch) -> DataFrame:
    """links and those that large groups add: rounds of leaders while each takes in an eighth of the components outside, then the rest in blocks."""
    left, turn = None, 0
    while True:
        open_ = _open(many, links, scratch)
        outside = open_.where("root <> main")
        n = outside.select("root").distinct().count()
        if not n:
            return links
        if left is not None and 8 * n > 7 * left:
            break
        left, turn = n, turn + 1
        # the next leaders of a group are lines outside, other ones in each round
        slot = F.pmod(F.xxhash64(F.lit(turn), "root"), F.lit(LEADS)).alias("slot")
        lead = outside.groupBy("band", "width", slot).agg(F.min(F.struct(F.xxhash64(F.lit(turn), "id").alias("h"), "id", "root")).alias("y"))
        lead = lead.select("band", "width", "y.id", "y.root").join(sketch, ["id", "width"])
        met = _side(lead, "a", "band", F.col("root").alias("ra")).join(_side(open_.join(sketch, ["id", "width"]), "b", "band", F.col("root").alias("rb")), "band").where("ra <> rb").where(_may())
        met = met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        links = links.union(_linked(scratch.cut(met), lines, scratch))
    return links.union(_linked(scratch.cut(_rest(open_, sketch)), lines, scratch))


def _dropped(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """doc_id, th, gone: for each text that loses lines their positions."""
    rows, places, linked = line_components(docs, scratch)
    known = places.join(linked, "id", "left").select("id", "place", "copies", F.coalesce("root", "id").alias("root"), F.col("root").isNotNull().alias("linked"))
    known = scratch.cut(known.where("linked or copies > 1"))
    kept = known.groupBy("root").agg(F.min("place").alias("kept"))
    kept = scratch.cut(known.join(kept, "root").select("id", "kept", "copies"))
    hot = rows.count() // SHARE
    # a hot line's copies stay where they are: fewer than SHARE rows are broadcast, whatever the data
    often = rows.join(F.broadcast(kept.where(F.col("copies") > hot)), "id")
    seldom = rows.join(kept.where(F.col("copies") <= hot), "id")
    gone = often.unionByName(seldom).where(F.struct("doc_id", "pos", "th") != F.col("kept"))
    return scratch.cut(gone.groupBy("doc_id", "th").agg(F.collect_set("pos").alias("gone")))


def dedup_lines(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """docs (doc_id, text, other columns) with only the kept lines in text, and n_lines, n_kept.

    Lines end at a line feed. Blank lines (nothing but spaces) are no lines for this: they stay and count in neither
    number. Equal lines are one line; of equal and linked lines the first by (doc_id, position) stays; a null doc_id
    sorts first. A null or empty text stays as it is, with 0 lines. Rows that repeat a doc_id and a text are one document
    for this and keep the same lines. Columns named like the new ones are replaced; any other name may occur."""
    scratch = scratch or Scratch(docs.sparkSession)
    names = [c for c in docs.columns if c not in ("n_lines", "n_kept")]
    gone = _dropped(docs.select("doc_id", "text"), scratch).select(F.col("doc_id").alias("d"), F.col("th").alias("t"), "gone")
    row = docs.select(F.struct(*names).alias("row")).withColumn("th", F.xxhash64("row.text"))
    out = row.join(gone.hint("shuffle_hash"), F.col("row.doc_id").eqNullSafe(F.col("d")) & (F.col("th") == F.col("t")), "left")
    lines = F.size(F.filter(F.split("row.text", "\n", -1), lambda x: F.length(F.trim(x)) > 0)).cast("long")
    out = out.select("row", "gone", F.when(F.col("row.text").isNull(), F.lit(0).cast("long")).otherwise(lines).alias("n_lines"))
    # sets are hashed, so a document of very many lines takes as many steps
    stay = "array_except(sequence(0, size(parts) - 1), gone)"
    new = F.expr(f"transform(array(split(row.text, '\\n', -1)), parts -> array_join(transform({stay}, i -> parts[i]), '\\n'))[0]")
    text = F.when(F.col("gone").isNull(), F.col("row.text")).otherwise(new)
    n_kept = F.col("n_lines") - F.coalesce(F.size("gone"), F.lit(0))
    return out.select(*[text.alias("text") if c == "text" else F.col("row")[c].alias(c) for c in names], "n_lines", n_kept.cast("long").alias("n_kept"))


def documents_with_own_lines(docs: DataFrame) -> DataFrame:
    """The documents with their kept lines; one that had lines and keeps none repeats others and goes. Columns named
    n_lines and n_kept are carried like all others."""
    names = docs.columns
    plain = docs.select("doc_id", "text", F.struct(*names).alias("row"))
    out = dedup_lines(plain).where("n_lines = 0 or n_kept > 0")
    return out.select(*[F.col("text") if c == "text" else F.col("row")[c].alias(c) for c in names])
