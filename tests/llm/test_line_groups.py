"""Line dedup: comparing the sets of a large group as tables, and packing of sets."""

import numpy as np
import pyarrow as pa

from chainrelay.llm import lines


def _group(n_rows: int):
    """One key's sets, some of them near copies, sorted by size."""
    rng = np.random.default_rng(5)
    base = rng.integers(0, 1 << 62, (n_rows, 2))
    base[1::9] = base[::9][: len(base[1::9])]  # same bits as the row before
    n = np.sort(rng.integers(8, 40, n_rows))
    k = np.int64(7) << 24 | n << 12 | rng.integers(0, 3, n_rows)
    return np.sort(k), base[:, 0], base[:, 1], rng.permutation(n_rows)


def _pairs(parts):
    return sorted(zip(*map(np.ndarray.tolist, map(np.concatenate, zip(*parts, strict=True))), strict=True))


def test_tables_find_the_pairs_of_lists_by_less_work(monkeypatch):
    tested, near = [], lines._Rows.near
    monkeypatch.setattr(lines._Rows, "near", lambda self, i, j: (tested.append(len(i)), near(self, i, j))[1])
    rows, alone = lines._Rows(*_group(700)), np.zeros(700, bool)
    by_table = _pairs(lines._small(rows, alone, None, 0, 4))
    few, tested[:] = sum(tested), []
    monkeypatch.setattr(lines, "WIDE", 1 << 40)
    assert by_table and by_table == _pairs(lines._small(rows, alone, None, 0, 4))
    assert 20 * few < sum(tested)
    tested[:] = []
    found = {(b, a) for b, a, *_ in _pairs(lines._big(rows, None, 0, 1 << 40))}
    assert 20 * sum(tested) < 700 * 699 // 2
    assert found == {(b, a) for b, a, *_ in _pairs(lines._small(rows, alone, None, 0, 1 << 40))}


def test_sets_are_packed_and_read_again():
    rng = np.random.default_rng(2)
    rows = rng.integers(0, 1 << 40, (50, lines.SET))
    rows[:, 7] = rng.integers(1, 6, 50) << 1
    tokens = rng.integers(0, 1 << 30, int((rows[:, 7] >> 1).sum())).astype(np.int32)
    twice = lines._Packed.joined([(rows, tokens), (rows[:5], tokens[: int((rows[:5, 7] >> 1).sum())])])
    once = twice.once()
    assert len(once.rows) == 50 and (once.rows[:, 7] & 1).sum() == 5
    again = list(lines._by_bucket([once.dealt(once.rows[:, 0] % 3)]))
    assert [b for b, _ in again] == [0, 1, 2]
    lists = lambda x: {tuple(r[:7]): x.tokens[e - n : e].tolist() for r, n, e in zip(x.rows.tolist(), x.sizes, np.cumsum(x.sizes), strict=True)}
    assert lists(once) == lists(_p := lines._Packed(rows, tokens)) == {k: v for _, x in again for k, v in lists(x).items()} and _p.sizes.sum() == len(tokens)


def test_one_pass_takes_texts_apart_for_sets_places_documents_and_counters():
    texts = ["b a a\n\nc d e f g", "", "a b\nc"]
    batch = pa.RecordBatch.from_pydict({"text": texts, "d": [5, 6, 7], "t": [50, 60, 70], "known": [True, False, True]})
    out = [r for x in lines._described(3)(iter([batch])) for r in x.to_pylist()]
    of = lambda c, n: np.concatenate([np.frombuffer(r[c], np.int64).reshape(-1, n) for r in out if r[c] is not None])
    assert of("docs", lines.DOC).tolist() == [[5, 50, 1, 2], [6, 60, 0, 0], [7, 70, 1, 2]]
    places = of("places", lines.PLACE)
    assert places[:, :3].tolist() == [[5, 50, 0], [5, 50, 2], [7, 70, 0], [7, 70, 1]]
    assert len(set(places[:, 3].tolist())) == 3 and places[0, 3] == places[2, 3]
    sets = np.concatenate([np.frombuffer(r["rows"], np.int64).reshape(-1, lines.SET) for r in out if r["rows"] is not None])
    assert sorted(map(tuple, sets[:, [2, 3, 4, 7]].tolist())) == [(5, 0, 2, 5), (5, 2, 5, 10), (7, 1, 1, 2)]
    assert sum(int(np.frombuffer(r["counts"], np.int64).sum()) for r in out if r["counts"] is not None) == 2 + 5 + 2 + 1
    counted = next(lines._counted(iter([pa.RecordBatch.from_pylist([{"bucket": r["bucket"], "counts": r["counts"]} for r in out if r["counts"] is not None] * 2)])))
    assert sum(int(np.frombuffer(x, np.int64).sum()) for x in counted.column("counts").to_pylist()) == 20


def test_rarest_tokens_come_first_and_cover_the_prefix():
    rng = np.random.default_rng(8)
    n = rng.integers(1, 60, 70_000 // 20)
    rows = np.zeros((len(n), lines.SET), np.int64)
    rows[:, 4], rows[:, 7] = n, n << 1 | rng.integers(0, 2, len(n))
    tokens = rng.integers(-(1 << 31), 1 << 31, n.sum()).astype(np.int32)
    rank = rng.permutation(lines.COUNTERS).astype(np.uint16)
    got, at, to = lines._Packed(rows, tokens).rarest(rank), 0, 0
    for k, size, many in zip(n.tolist(), got.sizes.tolist(), (rows[:, 7] & 1).tolist(), strict=True):
        own = sorted(tokens[at : at + k].view(np.uint32).tolist(), key=lambda x: (rank[x % lines.COUNTERS], x))
        keep = min(k, k - (4 * k + 4) // 5 + lines.LEVELS)
        assert size == keep and got.tokens[to : to + size].view(np.uint32).tolist() == own[:keep]
        at, to = at + k, to + size
    assert np.array_equal(got.rows[:, 7] & 1, rows[:, 7] & 1) and to == len(got.tokens)


def test_sets_that_went_look_for_no_partner_and_stay_partners(monkeypatch):
    tested, near = [], lines._Rows.near
    monkeypatch.setattr(lines._Rows, "near", lambda self, i, j: (tested.append(len(i)), near(self, i, j))[1])
    k, b0, b1, number = _group(700)
    batch = pa.RecordBatch.from_pydict({"bucket": pa.array([0], pa.int32()), "rows": [np.stack((k, b0, b1, number), axis=1).tobytes()]})

    def pairs(went):
        tested[:] = []
        return {(b, a) for x in lines._met(None, 0, 1 << 40, went)(iter([batch])) for b, a in zip(x.column("b").to_pylist(), x.column("a").to_pylist(), strict=True)}

    every, most = pairs(None), sum(tested)
    stay = {b for b in range(700) if b % 10 == 0}
    bits = np.packbits([b not in stay for b in range(700)] + [False] * ((1 << 16) - 700))
    held = type("Held", (), {"value": (bits, np.array([0, 700]))})
    got = pairs(held)
    assert got == {(b, a) for b, a in every if b in stay} and any(a not in stay for _, a in got)
    assert 4 * sum(tested) < most


def test_windows_of_ranks_lose_no_pair_where_fewer_sets_look_each_round():
    k, b0, b1, number = _group(900)
    k[:300] += 1 << 24  # a second key
    order = np.argsort(k)
    rows = np.stack([c[order] for c in (k, b0, b1, number)], axis=1)
    batch = pa.RecordBatch.from_pydict({"bucket": pa.array([0], pa.int32()), "rows": [rows.tobytes()]})
    went = np.array([b % 3 > 0 for b in range(900)])
    held = lambda *x: type("Held", (), {"value": x if len(x) > 1 else x[0]})
    bits = lambda on: np.packbits(np.append(on, np.zeros((1 << 16) - 900, bool)))
    for gone in (None, held(bits(went), np.array([0, 900])), held(bits(np.arange(900) % 9 > 0), np.array([0, 900]))):
        run = lambda probes, low, high: [r for x in lines._met(probes, low, high, gone)(iter([batch])) for r in x.to_pylist()]  # noqa: E731, B023
        every = {(r["b"], r["a"], r["key"]) for r in run(None, 0, 1 << 40)}
        got, probes, low, high = set(), None, 0, 1
        while True:
            now = run(probes, low, high)
            got |= {(r["b"], r["a"], r["key"]) for r in now}
            more = {r["b"] for r in now if r["more"]}
            if not more:
                break
            probes, low, high = held(bits(np.array([b in more for b in range(900)]))), high, high + 8
        assert every and got == every
