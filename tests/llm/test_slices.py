"""Batches reach Python objects few rows at a time, and whole."""

import pyarrow as pa

from tierflow.llm import common, near_dup


def test_rows_come_in_order_and_few_at_a_time():
    batches = [pa.RecordBatch.from_pydict({"x": list(range(n))}) for n in (1001, 0, 3)]
    got = [b.column("x").to_pylist() for b in common.sliced(iter(batches))]
    assert sum(got, []) == [*range(1001), *range(3)] and max(map(len, got)) <= common.SLICE


def test_sketches_take_a_large_batch_in_slices():
    class Table:
        def mapInArrow(self, f, schema):
            return f

    texts = [f"a text of seven words number {i}" if i % 5 else None for i in range(1000)]
    out = list(near_dup.sketches(Table())(iter([pa.RecordBatch.from_pydict({"doc_id": list(range(1000)), "text": texts})])))
    assert max(b.num_rows for b in out) <= 200
    assert [i for b in out for i in b.column("doc_id").to_pylist()] == list(range(1000))
