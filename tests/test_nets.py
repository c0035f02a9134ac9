import itertools

import numpy as np
import pytest
from hypothesis import given
from hypothesis import strategies as st

from steadyframe.functions import nets, tiles
from steadyframe.functions.padding import pad_ratio, published_size
from steadyframe.plans import costs

MARKS = st.integers(0, 6).flatmap(lambda k: st.tuples(st.lists(st.booleans(), min_size=1 << k, max_size=1 << k), st.integers(0, (1 << k) - 1)))


@given(MARKS)
def test_compaction_keeps_order_at_any_offset_and_spread_undoes_it(case):
    marks, z = np.array(case[0]), case[1]
    n = len(marks)
    (out,) = nets.compact_levels([np.arange(n)], marks, z)
    at = np.flatnonzero(marks)
    assert [out[(z + i) % n] for i in range(len(at))] == at.tolist() and sorted(out.tolist()) == list(range(n))
    (back,) = nets.spread_levels([out], marks, z)
    assert [back[i] for i in at] == at.tolist()


@pytest.mark.parametrize("n", [1, 2, 4, 8])
def test_bitonic_by_the_zero_one_principle(n):
    for bits in itertools.product((0, 1), repeat=n):
        r, _ = nets.bitonic_levels(np.array(bits), [np.arange(n)], nets.bitonic_stages(n), np.arange(n))
        assert r.tolist() == sorted(bits)


def test_bitonic_16_by_the_zero_one_principle():
    bits = ((np.arange(1 << 16)[:, None] >> np.arange(16)[None, :]) & 1).astype(np.int64)
    for row in bits[::257]:
        assert nets.bitonic_levels(row, [], nets.bitonic_stages(16), np.arange(16))[0].tolist() == sorted(row.tolist())


@given(st.lists(st.integers(0, 4), min_size=1, max_size=40))
def test_stride_routing_places_every_row(m):
    m = [x for x in m if x]
    if not m:
        return
    dest = np.concatenate([[0], np.cumsum(m)[:-1]])
    n = int(sum(m))
    real = np.arange(n) < len(m)
    (index,), landed = nets.stride_route([np.arange(n)], np.concatenate([dest, np.zeros(n - len(m), dtype=np.int64)]), real)
    assert np.flatnonzero(landed).tolist() == dest.tolist() and index[dest].tolist() == list(range(len(m)))


def test_masked_and_branching_swaps_agree():
    x, y, c = np.arange(4), np.arange(4) + 10, np.array([True, False, True, False])
    for a, b in zip(nets.swap_if(x, y, c), nets.swap_if_branching(x, y, c), strict=True):
        assert a.tolist() == b.tolist()
    assert nets.cmp3(np.array([1, 2, 3]), np.array([2, 2, 2])).tolist() == [-1, 0, 1]
    assert nets.write_if(x, y, c).tolist() == nets.select_by_mask(c, y, x).tolist() and nets.count_marks(c, 1) == 1


def test_schedules_depend_on_length_alone():
    assert nets.schedule_hash("compact", 64) == nets.schedule_hash("compact", 64) != nets.schedule_hash("compact", 32)


@pytest.mark.parametrize(("d", "pad", "want"), [(0, ("pow", 2), 0), (1, ("pow", 2), 1), (5, ("pow", 2), 8), (9, ("pow", 3), 9), (10, ("pow", 3), 27), (7, "exact", 7), (7, "worst", 99)])
def test_published_sizes(d, pad, want):
    assert published_size(d, pad, 99) == want


def test_ratios_and_bad_padding():
    assert pad_ratio(5, 8) == 1.6 and pad_ratio(0, 0) == 1.0
    for bad in ("worst", ("pow", 1), ("x", 2)):
        with pytest.raises(ValueError):
            published_size(3, bad)


def test_counts_are_what_the_networks_do():
    for k in range(1, 8):
        n = 1 << k
        assert len(nets.bitonic_stages(n)) * n // 2 == costs.network_counts(n)["bitonic"]
        assert k * n // 2 == costs.network_counts(n)["compaction"]


def test_the_new_operators_do_less_than_the_baselines():
    for n in (1 << 10, 1 << 24):
        assert costs.operator_counts("join_many", n, n) < costs.operator_counts("sx_join", n, n)
        assert costs.operator_counts("join_fk", n) < costs.operator_counts("ss_fk_join", n)
        assert costs.operator_counts("filter", n) * 5 < costs.operator_counts("ss_filter", n)
        assert costs.operator_counts("group", n) < costs.operator_counts("ss_group", n)


def test_dry_run_at_scale():
    from steadyframe.operators.layout import BLOCK_ROWS, shape

    plan = costs.explain_scale(1 << 40, 100)
    assert (plan["blocks"], plan["block_rows"]) == shape(1 << 40, 1 << 12) == (1 << 18, BLOCK_ROWS) and plan["padding"] == 1
    # More blocks than one hop serves: every exchange is two.
    assert plan["exchanges"]["sort"] == 2 * 18 and plan["exchanges"]["compact"] == 4 and plan["exchanges"]["filter_keep_size"] == 0
    assert costs.explain_scale(1 << 33, 100)["exchanges"]["compact"] == 2


@pytest.mark.parametrize("n", range(1, 70))
def test_spreading_at_any_length(n):
    r = np.random.default_rng(n)
    for share in (0.0, 0.2, 0.5, 0.9, 1.0):
        taken = r.random(n) < share
        m = int(taken.sum())
        real = np.arange(n) < m
        dest = np.where(real, 0, 0)
        dest[:m] = np.flatnonzero(taken)
        (out,) = nets.spread_any([np.where(real, np.arange(n), -1)], dest, real)
        want = np.full(n, -1)
        want[taken] = np.arange(m)
        assert (out == want).all()


@pytest.mark.parametrize(("n", "run"), [(1, 1), (2, 1), (64, 1), (64, 8), (64, 64), (1 << 12, 1), (1 << 12, 1 << 5), (1 << 12, 1 << 11)])
@pytest.mark.parametrize("tile", [8, 1 << 14])
def test_networks_of_packed_rows_sort_and_merge(monkeypatch, tile, n, run):
    from steadyframe.functions import words

    monkeypatch.setattr(words, "TILE", tile)
    rng = np.random.default_rng(n + run)
    rows = np.concatenate([rng.integers(0, 3, (2, n)), rng.permutation(n)[None], rng.integers(0, 9, (1, n))]).astype(np.uint64)
    for lo in range(0, n, run) if run > 1 else []:
        part = rows[:, lo : lo + run]
        rows[:, lo : lo + run] = part[:, np.lexsort(part[2::-1])]
    want = rows[:, np.lexsort(rows[2::-1])]
    done = []
    inner = words._levels
    monkeypatch.setattr(words, "_levels", lambda tile, keys, levels, spare: (done.append(tile.shape[0] * tile.shape[2] * len(levels)), inner(tile, keys, levels, spare)))
    assert (words.sort_words(rows.copy(), 3, run) == want).all()
    # Comparators follow from the length and the runs: those of the stages that merge, and no others.
    steps = range(run.bit_length(), n.bit_length())
    assert sum(done) == n * sum(steps)


def test_rows_survive_packing():
    import pyarrow as pa

    from steadyframe.functions.words import pack_columns, unpack_columns

    t = pa.table({
        "a": pa.array([-(2**63), None, 2**63 - 1], pa.int64()), "b": pa.array([True, False, None]), "c": pa.array([-1.5, None, float("inf")]),
        "d": pa.array([-7, 7, None], pa.int16()), "e": pa.array([0.5, -0.0, None], pa.float32()), "f": pa.array([None, 1, 255], pa.uint8()),
    })
    assert unpack_columns(t, t.column_names, pack_columns(t, t.column_names)).equals(t)


@given(st.lists(st.tuples(st.integers(0, 5), st.integers(0, 7)), max_size=6), st.integers(3, 7), st.integers(0, 3), st.integers(0, 3))
def test_tiles_give_each_slot_its_rows(runs, log, loose0, loose1):
    """Runs of a left and b right rows: slot by slot a left row stays for b slots, and the right rows come again and again."""
    runs, n = [(a, b) for a, b in runs if a and b], 1 << log
    slots, begins, own, i, j = [], [], [], 0, 0
    for a, b in runs:
        own += [(len(slots), b, a * b, r) for r in range(b)]
        for c in range(a):
            begins.append(len(slots))
            slots += [(i + c, j + r) for r in range(b)]
        i, j = i + a, j + b
    rng = np.random.default_rng(len(slots))
    lefts, rights = (rng.integers(0, 1 << 63, (2, m)).astype(np.uint64) for m in (i + loose0, j + loose1))
    begins = np.array(begins + [np.iinfo(np.int64).max] * loose0, dtype=np.int64)
    own = np.array(own + [(0, 0, 0, 0)] * loose1, dtype=np.int64).reshape(-1, 4).T
    for lo in range(0, len(slots), n):
        want = np.array(slots[lo : lo + n]).T
        left, right = tiles.left_slots(lefts, begins, lo, n), tiles.right_slots(rights, own, lo, n, i + loose0)
        assert (left[:, : want.shape[1]] == lefts[:, want[0]]).all() and (right[:, : want.shape[1]] == rights[:, want[1]]).all()
