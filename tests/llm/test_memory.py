"""What Python workers hold while they work and keep while they wait."""

import tracemalloc

import numpy as np
import psutil

from bucketjoin.llm import set_join
from bucketjoin.llm.blobs import packed, unpacked
from bucketjoin.llm.shared import lean

_U = np.uint64


def wide_entries(n, kinds, rows=50):
    """Batches of wide entries, as they reach the task that counts them, and their keys and owners."""
    rng = np.random.default_rng(3)
    key, owner = rng.integers(0, kinds, n, dtype=np.uint64), rng.integers(0, 60_000, n).astype(np.uint16)
    batches = []
    for chunk, at in enumerate(np.array_split(np.arange(n), rows)):
        cols = [(key[at] & _U(0xFFFFFFFF)).astype(np.uint32), (key[at] >> _U(32)).astype(np.uint8), owner[at]]
        batches.append(set_join._batch([0], chunk, set_join._WIDE, [packed(c, [0, len(c)]) for c in cols]))
    return batches, key


def test_waiting_workers_give_memory_back():
    pins = []

    def work(batches):
        held = [np.ones(12_000) for _ in range(3_000)]
        pins.append(np.ones(100))  # the heap does not end where the arrays did
        yield from batches
        del held

    before = psutil.Process().memory_info().rss
    assert list(lean(work)(iter(()))) == []
    assert psutil.Process().memory_info().rss - before < 100 << 20


def test_counting_sorts_a_share_of_the_entries_at_a_time():
    n = 2_000_000
    batches, key = wide_entries(n, 1_500_000)
    tracemalloc.start()
    seen = sum(len(unpacked(b.column(3), np.uint64)[0]) for b in set_join._count(1)(iter(batches)))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    _, of, count = np.unique(key, return_inverse=True, return_counts=True)
    assert seen == int((count[of] > 1).sum())
    assert most < 60 * n


def test_counts_are_the_same_for_any_share(monkeypatch):
    found = []
    for share in (500_000, 999):
        monkeypatch.setattr(set_join, "SLICE", share)
        rows = []
        for b in set_join._count(1)(iter(wide_entries(20_000, 9_000)[0])):
            for i, chunk in enumerate(b.column(1).to_pylist()):
                rows += zip([chunk] * 20_000, *(unpacked(b.column(3 + j).slice(i, 1), t)[0].tolist() for j, t in enumerate((np.uint64, np.uint16, np.uint8))))
        found.append(sorted(rows))
    assert found[0] == found[1] and len(found[0]) > 10_000
