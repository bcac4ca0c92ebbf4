"""Columns as pieces by part, and memory that goes back when a task ends."""

import re
from pathlib import Path

import numpy as np
import pyarrow as pa

from slicemm.llm import line_dedup, packed
from slicemm.llm.common import trimmed


def test_pieces_are_found_for_all_parts_at_once(monkeypatch):
    rng = np.random.default_rng(5)
    parts = np.sort(rng.integers(-1, 300, 5000))
    wide = rng.integers(0, 1 << 64, 5000, np.uint64)
    columns = (wide, rng.integers(-(1 << 62), 1 << 62, 5000), rng.integers(-9, 9, 5000), np.where(parts % 2, 7, parts * 1000), np.full(5000, np.uint64((1 << 64) - 1)))
    wanted = [(p, packed.pack(tuple(c[parts == p] for c in columns))) for p in np.unique(parts).tolist()]

    def one_by_one(*_):
        raise AssertionError("a part was packed on its own")

    monkeypatch.setattr(packed, "pack", one_by_one)
    got = packed.pieces(parts, columns)
    assert list(zip(got.column(0).to_pylist(), got.column(1).to_pylist(), strict=True)) == wanted
    for (p, body) in wanted[:20]:
        assert all((a == c[parts == p]).all() for a, c in zip(packed.unpack(body), columns, strict=True))
    assert packed.pieces(parts[:0], tuple(c[:0] for c in columns)).num_rows == 0


def held_mb() -> float:
    return sum(map(int, re.findall(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1000


def test_a_task_gives_its_memory_back():
    def run(batches):
        for batch in batches:
            arrays = [np.ones(1 << 13) for _ in range(1000)]  # 64 MB below malloc's limit for mapped blocks
            keep = [pa.array(np.arange(1 << 12)).cast(pa.float64()) for _ in range(1000)]
            yield batch.slice(0, len(arrays) - len(keep) + 1)

    before = held_mb()
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2])], names=["x"])
    assert [b.num_rows for b in trimmed(run)(iter([batch]))] == [1]
    assert held_mb() - before < 16


def test_only_wanted_lines_are_cut_into_words(monkeypatch):
    texts = ["a b\n\nc", None, "", "\n", "x y z", "é b\r\nlast\n"]
    places = [(d, k) for d, t in enumerate(texts) for k in range(5)]
    column = pa.array(["before", *texts, "after"]).slice(1, len(texts))
    of, number, lines = line_dedup.these_lines(column, *map(np.array, zip(*places, strict=True)))
    got = dict(zip(zip(of.tolist(), number.tolist(), strict=True), [x.decode() for x in lines.to_pylist()], strict=True))
    assert got == {(d, k): line for d, t in enumerate(texts) for k, line in enumerate((t or "").split("\n"))}
    whole, own = line_dedup.Lines(column), line_dedup.Lines(lines)
    assert list(zip(whole.doc.tolist(), whole.number.tolist(), strict=True)) == list(zip(of[own.doc].tolist(), number[own.doc].tolist(), strict=True))
    assert (whole.item == own.item).all() and (whole.size == own.size).all()
