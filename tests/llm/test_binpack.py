import numpy as np
from hypothesis import given
from hypothesis import strategies as st

from steadyframe.llm.binpack import best_fit_decreasing, first_fit_decreasing, offsets_in_bins

SIZES = st.lists(st.integers(1, 20), max_size=60).map(lambda x: np.array(x, dtype=np.int64))


def plain(sizes, capacity, best):
    free, out = [], [0] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        fits = [b for b in range(len(free)) if free[b] >= sizes[i]]
        if best and fits:
            least = min(free[b] for b in fits)
            fits = [b for b in fits if free[b] == least]
        if not fits:
            free.append(capacity)
            fits = [len(free) - 1]
        b = fits[0]
        free[b] -= sizes[i]
        out[i] = b
    return out, sorted(free)


@given(SIZES)
def test_first_fit_is_that_of_a_plain_loop(sizes):
    assert first_fit_decreasing(sizes, 20).tolist() == plain(sizes, 20, False)[0]


@given(SIZES)
def test_best_fit_fills_bins_as_a_plain_loop_does(sizes):
    bins = best_fit_decreasing(sizes, 20)
    free = sorted(20 - int(sizes[bins == b].sum()) for b in set(bins.tolist()))
    assert free == plain(sizes, 20, True)[1]


@given(SIZES)
def test_offsets_have_no_gaps(sizes):
    bins = first_fit_decreasing(sizes, 20)
    at = offsets_in_bins(bins, sizes)
    for b in set(bins.tolist()):
        spans = sorted((int(at[i]), int(at[i] + sizes[i])) for i in np.flatnonzero(bins == b))
        assert spans[0][0] == 0 and all(x[1] == y[0] for x, y in zip(spans, spans[1:], strict=False)) and spans[-1][1] <= 20
