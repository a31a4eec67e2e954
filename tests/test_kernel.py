import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rankstream import sizing
from rankstream.buffers import Buffer, Merger, Sketch, collapse, output


def weight(parts):
    return sum(int(np.broadcast_to(w, (len(p),)).sum()) for p, w in parts)


@given(st.lists(st.tuples(st.integers(1, 5), st.lists(st.integers(0, 20), min_size=4, max_size=4)), min_size=2, max_size=5), st.booleans())
def test_collapse_equals_copying(groups, parity):
    buffers = [Buffer(np.sort(np.array(v)), w, 0) for w, v in groups]
    got, after = collapse(buffers, parity, 1)
    copies = np.sort(np.concatenate([np.repeat(b.items, b.weight) for b in buffers]))
    w = sum(b.weight for b in buffers)
    first = (w + 1) // 2 if w % 2 else w // 2 + parity
    assert got.items.tolist() == [copies[j * w + first - 1] for j in range(4)]
    assert got.weight == w and after == (parity ^ (w % 2 == 0))


@given(st.lists(st.tuples(st.integers(1, 4), st.lists(st.integers(0, 9), min_size=1, max_size=6)), min_size=1, max_size=4), st.integers(1, 100))
def test_output_equals_copying(groups, percent):
    copies = np.sort(np.concatenate([np.repeat(v, w) for w, v in groups]))
    got = output([(np.array(v), w) for w, v in groups], [(percent, 100)])[0]
    assert got == copies[sizing.target_rank((percent, 100), len(copies)) - 1]


@settings(deadline=None, max_examples=60)
@given(st.integers(0, 3000), st.integers(1, 300), st.integers(0, 9))
def test_weights_sum_to_n_at_every_prefix(n, chunk, seed):
    s = Sketch(4, 7, 3, seed)
    x = np.arange(n)
    for a in range(0, n, chunk):
        s.update(x[a : a + chunk])
        assert weight(s.parts()) == s.n == min(a + chunk, n)
        assert len(s.full) <= 4
    m = Merger(7, 3)
    m.absorb(s.seal())
    assert weight(m.parts()) == n


def test_levels_of_a_tree_of_five_buffers():
    s = Sketch(5, 1, None)
    levels = []
    for v in range(20):
        s.update(np.array([v]))
        levels.append(s.height)
    assert levels.index(1) == 5 and levels.index(2) == 15


@pytest.mark.parametrize("policy", ["lowest", "pairwise", "pairwise_eager"])
@pytest.mark.parametrize("order", ["shuffled", "asc", "desc", "organ"])
def test_certain_bound_holds(policy, order):
    x = np.random.default_rng(1).permutation(5000)
    x = {"shuffled": x, "asc": np.sort(x), "desc": -np.sort(-x), "organ": np.concatenate([np.arange(0, 5000, 2), np.arange(1, 5000, 2)[::-1]])}[order]
    s = Sketch(5, 50, None, policy=policy)
    s.update(x)
    for phi in (0.01, 0.25, 0.5, 0.75, 1):
        assert abs(s.quantiles([phi])[0] + 1 - sizing.target_rank(phi, 5000)) <= s.certificate()


def test_one_representative_a_block_and_all_places_alike():
    counts = np.zeros(8)
    for seed in range(800):
        s = Sketch(2, 4, None, seed, fixed=8)
        s.update(np.arange(32))
        picked = np.concatenate([b.items for b in s.full])
        assert sorted(picked // 8) == [0, 1, 2, 3]
        counts += np.bincount(picked % 8, minlength=8)
    assert ((counts - 400) ** 2 / 400).sum() < 24.3  # chi-square, 7 degrees, 0.999


def test_open_block_is_uniform():
    counts = np.zeros(5)
    for seed in range(1000):
        s = Sketch(2, 4, None, seed, fixed=8)
        s.update(np.arange(3))
        s.update(np.arange(3, 5))
        counts[s.open_item] += 1
    assert ((counts - 200) ** 2 / 200).sum() < 18.5


def test_block_length_doubles_at_onset():
    x, lay = np.arange(200_000), sizing.solve(0.1, 1e-4)
    s = Sketch(lay.b, lay.k, lay.h, 3)
    s.update(x[: lay.onset_n])
    assert s.step == 0
    s.update(x[lay.onset_n : lay.onset_n + 1])
    assert s.step == 1 and s.block == 2
    s.update(x[lay.onset_n + 1 :])
    assert s.step > 3


def test_batch_edges_do_not_matter_for_block_edges():
    a, b = Sketch(3, 5, None, fixed=4), Sketch(3, 5, None, fixed=4)
    a.update(np.arange(100))
    for i in range(100):
        b.update(np.array([i]))
    assert [len(x.items) for x in a.full] == [len(x.items) for x in b.full] and a.filled == b.filled and a.open_seen == b.open_seen


@pytest.mark.parametrize("eps", [0.1, 0.05])
@pytest.mark.parametrize("parts", [1, 7])
def test_ranks_within_eps_where_sampling_has_begun(eps, parts):
    lay = sizing.parallel_solve(eps, 1e-4)
    for seed in range(4):
        x = np.random.default_rng(seed).permutation(60_000) + 1
        m = Merger(lay.k, 64, seed)
        for i, piece in enumerate(np.array_split(x, parts)):
            s = Sketch(lay.b, lay.k, lay.h, 10 * seed + i)
            s.update(piece)
            m.absorb(s.seal())
        for phi in (0.1, 0.5, 0.9):
            assert abs(output(m.parts(), [phi])[0] - phi * 60_000) <= eps * 60_000


def test_thinning_by_weight_ratio():
    m = Merger(100)
    m.weight, m.items = 8, np.arange(5)
    m._absorb_partial(np.arange(100, 110), 2)  # ten of weight 2: two blocks of four, and two left
    assert len(m.items) == 7 and m.weight == 8 and m.rest_weights == [4]


def test_layouts_must_agree_and_strings_work():
    with pytest.raises(ValueError):
        s = Sketch(2, 3, None)
        Merger(4).absorb(s.seal())
    s = Sketch(3, 4, 2)
    words = np.array([f"w{i:04d}" for i in range(500)], object)
    s.update(words)
    assert s.quantiles([0.5])[0].startswith("w0")
    assert Sketch(2, 3, None).quantiles([0.5]) == [None]


def test_failure_stays_under_delta():
    lay = sizing.solve(0.1, 0.05)
    x = np.random.default_rng(0).permutation(20_000) + 1
    bad = 0
    for seed in range(200):
        s = Sketch(lay.b, lay.k, lay.h, seed)
        s.update(x)
        bad += abs(s.quantiles([0.5])[0] - 10_000) > 2000
    assert bad / 200 <= 0.05
