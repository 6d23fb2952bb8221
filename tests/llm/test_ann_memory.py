import numpy as np
import pyarrow as pa

from graphfold.llm import ann


def test_visits_are_dealt_a_few_at_a_time():
    """64 queries of 4,000 leaves were one batch of 256,000 rows with their vectors."""
    ids, visits = np.arange(-3, 61), 4000
    vec = pa.array([[float(i)] * 8 for i in ids], pa.list_(pa.float64()))
    leaves = pa.array([list(range(i % 7, i % 7 + visits)) for i in ids.tolist()], pa.list_(pa.int64()))
    batch = pa.RecordBatch.from_arrays([pa.array(ids), vec, leaves, pa.array(ids * 1.0)], names=["query_id", "q", "leaves", "floor"])
    out = list(ann._Deal({5: 3}, {9: 2}, True)(iter([batch])))
    assert max(b.num_rows for b in out) <= ann.PAIRS
    got = sorted((r["leaf"], r["i"], r["j"], r["query_id"], r["q"][0], r["floor"]) for b in out for r in b.to_pylist())
    want = [(v, i * 0x9E3779B1 % 2**32 % {5: 3}.get(v, 1), j, i, float(i), float(i)) for i in ids.tolist() for v in range(i % 7, i % 7 + visits) for j in range({9: 2}.get(v, 1))]
    assert got == sorted(want)
