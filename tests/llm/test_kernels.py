"""The operators' kernels against brute force; no Spark."""

import math
import random
import re
import struct
import tracemalloc
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rankstream.llm import decontaminate, fingerprints, licences, lm, neardup, packing, quality, sharding, textkernel, toxicity

TEXT = st.text(alphabet="ab Z9.,-éß\n\t", max_size=40)
WORDS = re.compile("[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+")


def low(text):
    return "".join(c.lower() if c.isascii() else c for c in text)


def slices_of(texts):
    return next(textkernel.slices(pa.array(texts, pa.string()), 1 << 30))


@settings(deadline=None)
@given(st.lists(st.one_of(st.none(), TEXT), min_size=1, max_size=8))
def test_words_and_shingles_equal_python(texts):
    _, data, offsets = slices_of(texts)
    h, first = textkernel.words(data, offsets)
    want = [WORDS.findall(low(t or "")) for t in texts]
    assert np.diff(first).tolist() == [len(w) for w in want]
    flat = [w for ws in want for w in ws]
    names = dict(zip(h.tolist(), flat, strict=True))
    assert len(names) == len(set(flat))
    s, begins = textkernel.shingles(h, first)
    grams = [[tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))] if w else [] for w in want]
    assert np.diff(begins).tolist() == [len(g) for g in grams]
    assert len(set(s.tolist())) == len({g for gs in grams for g in gs})


def test_slices_cover_all_rows():
    texts = ["x" * n for n in (0, 5, 100, 3, 0, 50)] + [None]
    got = [(at, len(o) - 1) for at, _, o in textkernel.slices(pa.array(texts, pa.string()), 60)]
    assert sum(n for _, n in got) == len(texts) and got[0][0] == 0
    assert list(textkernel.slices(pa.array([], pa.string()))) == []


# packing


@given(st.integers(0, 100_000))
def test_pieces_are_powers_of_two(n):
    p = packing.pieces(n)
    assert sum(p) == n and all(x & (x - 1) == 0 and x <= 4096 for x in p) and p == sorted(p, reverse=True)


def test_ids_equal_the_library():
    coder = packing.WordEncoder(packing.tokenizer_path())
    assert coder.by_word
    random.seed(1)
    alphabet = list("abcXYZ  \n\t'’.,!?0189éÉßüñ-_") + ["'s", "'ll", " don't ", "Σ", "İ", "<|endoftext|>", "漢", "é", "ﬁ", "\x1f", "\xa0"]
    texts = ["".join(random.choice(alphabet) for _ in range(random.randrange(60))) for _ in range(600)] + ["", " ", "a" * 5000]
    for text, got in zip(texts, coder.encode_many(texts), strict=True):
        assert list(struct.unpack(f"<{len(got) // 4}I", got)) == coder.model.encode(text, add_special_tokens=False).ids, text


def test_byte_level_file_is_encoded_whole():
    coder = packing.WordEncoder(packing.tokenizer_path("byte_bpe_50k.json"))
    assert not coder.by_word
    got = next(coder.encode_many(["Hello  World"]))
    assert list(struct.unpack(f"<{len(got) // 4}I", got)) == coder.model.encode("Hello  World", add_special_tokens=False).ids


# sharding


def brute_lpt(sizes, shards):
    loads = [0] * shards
    for s in sorted(sizes, reverse=True):
        loads[loads.index(min(loads))] += s
    return sorted(loads)


@given(st.lists(st.integers(1, 50), min_size=1, max_size=60), st.integers(2, 6))
def test_schedule_of_single_groups_is_lpt(sizes, shards):
    plan = sharding.schedule([(1, s) for s in sorted(sizes, reverse=True)], [0.0] * shards)
    loads = [sum(s * q[i] for s, q in zip(sorted(sizes, reverse=True), plan, strict=True)) for i in range(shards)]
    assert sorted(loads) == brute_lpt(sizes, shards)
    held = [0.0] * shards
    sharding.largest_first(sorted(sizes, reverse=True), held)
    assert sorted(held) == brute_lpt(sizes, shards)


def test_schedule_of_cells_places_every_group():
    plan = sharding.schedule([(1, 800), (1000, 5000), (333, 333)], [0.0] * 7)
    assert [sum(q) for q in plan] == [1, 1000, 333]
    loads = [800 * plan[0][i] + 5 * plan[1][i] + plan[2][i] for i in range(7)]
    assert max(loads) - min(loads) <= 5


# fingerprints


def test_multiset_of_paragraphs():
    f = fingerprints.fingerprint
    a, b, c = b"One line here now", b"another line of text", "drei Wörter überall".encode()
    assert np.array_equal(f(a + b"\n" + b + b"\n" + c), f(c + b"\n" + a + b"\n" + b))
    assert np.array_equal(f(a + b"\n" + b), fingerprints.add(f(a), f(b)))
    assert np.array_equal(fingerprints.subtract(f(a + b"\n" + b), f(b)), f(a))
    assert not np.array_equal(f(a + b"\n" + a), f(a))
    assert np.array_equal(fingerprints.from_text(fingerprints.to_text(f(a))), f(a))
    assert fingerprints.likeness(f(a), f(a)) == 1 and fingerprints.likeness(f(b""), f(b"")) == 1 and fingerprints.likeness(f(b""), f(a)) == 0


def test_likeness_estimates_shared_windows():
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(7))
    one, two = [word() for _ in range(400)], [word() for _ in range(400)]
    f = lambda w: fingerprints.fingerprint(" ".join(w).encode())
    assert fingerprints.likeness(f(one), f(two)) < 0.25
    assert 0.3 < fingerprints.likeness(f(one), f(one[:200] + two[:200])) < 0.7
    assert fingerprints.likeness(f(one), f(one[:390] + two[:10])) > 0.85


# licences


@settings(deadline=None, max_examples=30)
@given(st.sampled_from(licences.templates()), st.integers(0, 2**32), st.floats(0, 0.5))
def test_every_match_holds_a_mark(template, seed, rate):
    """Units made by changing words of a template: if they match it still, they hold a mark."""
    rng, held = random.Random(seed), licences.marks(licences.templates(), 0.8)
    words = licences._words(template[2])
    unit = [w if rng.random() > rate else "zz" for w in words]
    a, b = set(licences._pairs(unit)), set(licences._pairs(words))
    if 2 * len(a & b) >= 0.8 * (len(a) + len(b)):
        assert any(f" {m} " in f" {' '.join(unit)} " for m in held)


def test_anchors_stand_in_their_templates():
    spots = licences.anchors(licences.templates())
    for _, _, body in licences.templates():
        words = licences._words(body)
        mine = [p for p, before, n in spots if n == len(words) and words[before : before + 2] == p.split()]
        assert len(mine) >= min(licences.ANCHORS, len(words) - 1)


# language model


def test_table_equals_recursion_and_sums_to_one():
    texts = ["the cat sat on the mat. The hat!", "a cat and a bat\nsat", "", "éà the"]
    order, slow = 3, lm.Adaptive(3)
    for t in texts:
        codes = [0] * order + [b + 1 for b in t.encode().lower()] + [0]
        for i in range(order, len(codes)):
            slow.learn(tuple(codes[i - order : i]), codes[i])
    levels = [{sum(x << (9 * j) for j, x in enumerate(reversed(c))): dict(s) for c, s in slow.counts[k].items()} for k in range(order + 1)]
    fast, asked = lm.build(levels), [*texts, "the zebra çat", "xyz", "a\0"]
    assert fast.score(pa.array(asked)) == pytest.approx([slow.score(t, learn=False) for t in asked], abs=1e-4)
    for context in ((0, 0, 0), (117, 105, 102), (33, 33, 33)):
        assert sum(slow.probability(context, s) for s in range(257)) == pytest.approx(1)
    unseen = 257 - (fast.logp.shape[1] - 1)
    p = 10.0 ** fast.logp.astype(float)
    assert p[:, :-1].sum(1) + unseen * p[:, -1] == pytest.approx(np.ones(len(p)), abs=1e-5)


def test_counts_of_grams_and_no_training():
    got = Counter()
    for b in lm._grams(2, 3)([pa.RecordBatch.from_arrays([pa.array(["Ab", "ab", None])], names=["t"])]):
        for part, k, n in zip(*(b.column(i).to_pylist() for i in (0, 2, 3)), strict=True):
            assert (lm._part(lm._ints(k), 3) == part).all()
            got.update(dict(zip(lm._ints(k).tolist(), lm._ints(n).tolist(), strict=True)))
    a, b = 98, 99
    assert got == {a: 2, a << 9 | b: 2, a << 18 | b << 9: 2, 0: 1}
    empty = lm.build([{}, {}])
    assert empty.score(pa.array(["ab"])) == pytest.approx([-3 * math.log10(257)], abs=1e-4)
    assert lm.Adaptive(2).score("") == pytest.approx(-math.log10(257))


def test_adaptive_code_shrinks_with_repetition():
    assert lm.Adaptive().score("abcabc " * 30) > 4 * lm.Adaptive().score("abcabc " * 3)


# toxicity


def test_composed_machine_equals_running_one_after_another():
    parts = [toxicity._scope("R", 0.7, 0), toxicity._scope("N", 0.5, 3), toxicity._targeting()]
    both = parts[0].compose(parts[1]).compose(parts[2])
    random.seed(3)
    for _ in range(300):
        s = "".join(random.choice("ITPNRO") for _ in range(random.randrange(12)))
        want = [math.prod(f) for f in zip(*(p.factors(s) for p in parts), strict=True)]
        assert both.factors(s) == pytest.approx(want)


def test_grammar_weighs_context():
    m = toxicity.Scanner(toxicity.Model({"moron": 8.0, "lowei*": 6.0}))
    c = lambda t: m.clause(t.encode())
    assert c("you moron") > c("the moron") > c("not a moron") > 0
    assert c("he said moron here") < c("the moron") and c("nothing here") == 0 and c("loweiten da") == 6.0
    assert c("they will kill you now kill") > c("kill time")
    w, n = m.weights(pa.array(["Fine. A Moron! Ok\nMORON", None, "", "moronic"]))
    assert w.tolist() == [16.0, 0, 0, 0] and n.tolist() == [2, 0, 0, 0]


def test_learning_finds_words_and_stems():
    random.seed(5)
    fill = [f"word{i}" for i in range(200)]
    def text(marks):
        return " ".join(random.choices(fill, k=30) + marks)
    data = [(0, text([])) for _ in range(300)] + [(1, text(["clod"])) for _ in range(30)] + [(1, text([f"zwork{random.choice('abcdefghijkl')}{random.choice('mnopq')}"])) for _ in range(40)]
    m = toxicity.learn(data)
    assert "clod" in m.insults and any(k.startswith("zwor") and k.endswith("*") for k in m.insults)
    s = toxicity.Scanner(m).scores(pa.array([t for _, t in data]))[0]
    assert ((s >= 0.7) == np.array([y == 1 for y, _ in data])).mean() > 0.99
    assert toxicity.learn([(0, "a")]).insults == {} and toxicity.learn([]).insults == {}


def brute_match(patterns, words):
    """The heaviest pattern that ends at each word, by trying all; without one the class is other."""
    out = []
    for i in range(len(words)):
        ends = [said for p, said in patterns.items() if tuple(words[max(0, i + 1 - len(p)) : i + 1]) == p]
        out.append(max(ends, key=lambda x: x[1], default=("O", 0.0))[1])
    return out


@given(st.lists(st.sampled_from([b"a", b"b", b"c"]), max_size=12), st.lists(st.lists(st.sampled_from([b"a", b"b", b"c"]), min_size=1, max_size=3).map(tuple), min_size=1, max_size=6, unique=True))
def test_matcher_equals_brute_force(words, patterns):
    patterns = {p: ("I", float(i + 1)) for i, p in enumerate(patterns)}
    matcher, state, got = toxicity.Matcher(patterns), 0, []
    for w in words:
        state = matcher.step(state, w)
        got.append(matcher.out[state][1])
    assert got == brute_match(patterns, words)


def test_patterns_of_two_words():
    """Neither word marks a toxic text by itself; the two in a row do."""
    rng = random.Random(4)
    filler = [f"w{i}" for i in range(300)]
    draw = lambda n: [rng.choice(filler) for _ in range(n)]
    data = []
    for i in range(400):
        toxic = i % 4 == 0
        words = draw(8) + (["rotten", "fruit"] if toxic else rng.choice([["rotten", "wood"], ["fresh", "fruit"], ["fruit", "rotten"]])) + draw(8)
        data.append((int(toxic), " ".join(words)))
    model = toxicity.learn(data)
    assert "rotten fruit" in model.insults and not {"rotten", "fruit"} & set(model.insults)
    scanner = toxicity.Scanner(model)
    s = scanner.scores(pa.array(["some rotten fruit", "some fruit rotten", "rotten. fruit", "they will kill you", "kill time"]))[0]
    assert s[0] > 0.7 > max(s[1], s[2]) and s[3] > s[4]


def test_learning_holds_little_of_long_texts(monkeypatch):
    rng = np.random.default_rng(3)
    rows = [(i % 2, " ".join(f"w{x}" for x in rng.integers(0, 1 << 40, 8000)) + " you lummox." * (i % 2)) for i in range(80)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(80)), pa.array([y for y, _ in rows]), pa.array([t for _, t in rows])], names=["doc_id", "label", "text"])
    tracemalloc.start()
    got = next(iter(toxicity._train([batch]))).to_pydict()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert b"lummox" in got["marks"][0] and peak < 250e6
    # The ranges decide what is held at once, not what is learned.
    monkeypatch.setattr(toxicity, "PART_BYTES", 1 << 16)
    model = toxicity.learn(rows)
    assert [k.encode() for k in model.insults] == got["marks"][0] and list(model.insults.values()) == got["weights"][0]
    assert (model.slope, model.shift) == (got["slope"][0], got["shift"][0])


def test_learning_from_toxic_texts_without_words():
    assert toxicity.learn([(1, "?!"), (1, ""), (0, "plain words")]).insults == {}


@pytest.mark.parametrize("noisy", [0, 1])
def test_calibration_settles_beside_mislabelled_texts(noisy):
    """Whole Newton steps ran away from some of these, and the model then accepted or rejected every text."""
    rng = random.Random(1)
    fill = [f"word{i}" for i in range(200)]
    text = lambda k: " ".join(rng.choices(fill, k=12) + ["clod"] * k + rng.choices(fill, k=12))
    for clean, none, one, many in ((300, 0, 0, 30), (300, 3, 3, 150), (600, 8, 10, 60)):
        data = [(0, text(0)) for _ in range(clean)] + [(0, text(3)) for _ in range(noisy)] + [(1, text(k)) for k, n in ((0, none), (1, one), (4, many)) for _ in range(n)]
        model = toxicity.learn(data)
        scanner = toxicity.Scanner(model)
        s = scanner.scores(pa.array([text(4), text(0)]))[0]
        assert s[0] > 0.7 and s[1] < 0.5
        x, y = np.minimum(scanner.weights(pa.array([t for _, t in data]))[0], 20) / 5, np.array([y for y, _ in data])
        slope, p = model.slope * 5, 1 / (1 + np.exp(-model.slope * 5 * x - model.shift))
        assert abs(((p - y) * x).sum() + 0.1 * (slope - 2)) < 1e-4 and abs((p - y).sum() + 0.1 * (model.shift + 3)) < 1e-4


# quality


def test_features_do_not_cross_rows_and_match_alone():
    texts = ["Good prose here.", "", "WOW!! WOW!! wow", None, "a a a"]
    _, data, offsets = slices_of(texts)
    f, b = quality.features(data, offsets)
    for i, t in enumerate(texts):
        _, d, o = slices_of([t])
        assert f[b[i] : b[i + 1]].tolist() == quality.features(d, o)[0].tolist()


def test_training_separates_and_empty_model_is_even():
    random.seed(0)
    good = [" ".join(random.choices(["sun", "moon", "star"], k=20)) for _ in range(60)]
    bad = [" ".join(w + "###" for w in random.choices(["sun", "moon", "star"], k=20)) for _ in range(60)]
    rows = []
    for t, y in [x for pair in zip([(g, 1) for g in good], [(b, 0) for b in bad], strict=True) for x in pair]:
        i, c = np.unique(quality.features(*slices_of([t])[1:])[0], return_counts=True)
        rows.append((np.append(i, 1 << quality.BITS), np.append(c * quality.SCALE / c.sum(), 1.0), y))
    m = quality.train_rows(rows)
    s = quality.score_texts(m, pa.array(good + bad))
    assert (s[:60] > 0.7).all() and (s[60:] < 0.7).all()
    assert quality.score_texts(quality.Model(np.zeros(1 << quality.BITS, np.float32), 0.0), pa.array(["x", None])).tolist() == [0.5, 0.5]


# decontamination


def test_search_equals_brute_force():
    rng = random.Random(4)
    vocabulary = [f"w{i}" for i in range(3000)]
    draw = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    items = [draw(n) for n in (3, 5, 6, 9, 20, 33, 40, 80, 200, 700)] + [[], ["solo"]]
    docs = []
    for item in items:
        docs.append(draw(300) + item + draw(2000))
        docs.append(draw(10) + item[: int(len(item) * 0.9)] + draw(10))
        docs.append(draw(10) + item[: int(len(item) * 0.6)] + draw(10))
    docs += [[], draw(4), draw(20_000)]
    index = decontaminate.Index(list(range(len(items))), [" ".join(i) for i in items])
    got = {(r, i): c for r, i, c in index.search(pa.array([" ".join(x) for x in docs]), 0.8)}
    want = {}
    for i, item in enumerate(items):
        w = min(len(item), 5)
        grams = {tuple(item[j : j + w]) for j in range(len(item) - w + 1)} if w else set()
        for r, doc in enumerate(docs):
            have = {tuple(doc[j : j + w]) for j in range(len(doc) - w + 1)} if w else set()
            if grams and len(grams & have) >= 0.8 * len(grams) - 1e-9:
                want[r, i] = len(grams & have)
    assert got == want and len(want) >= 15


def test_tail_equals_the_whole_trie():
    texts = ["the cat sat on the mat", "a cat, a hat", "zz", "", "ab" * 40]
    order, levels, grams = 5, [{} for _ in range(6)], Counter()
    for t in texts:
        codes = [0] * order + [b + 1 for b in t.encode()] + [0]
        for i in range(order, len(codes)):
            grams[sum(codes[i - j] << (lm.CODE * j) for j in range(order + 1))] += 1
            for k in range(order + 1):
                here = levels[k].setdefault(sum(codes[i - j] << (lm.CODE * (j - 1)) for j in range(1, k + 1)), Counter())
                here[codes[i]] += 1
    whole, none = lm.build(levels), lm.Head(np.zeros(0, np.int64), np.zeros(0), order)
    low = []
    for k in range(lm.NEAR):
        c = Counter()
        for g, n in grams.items():
            c[g & ((1 << lm.CODE * (k + 1)) - 1)] += n
        key = sorted(c)
        low.append((np.array(key), np.array([c[x] for x in key])))
    asked = pa.array([*texts, "the zebra cat", "qqq", "a mat hat"])
    head, rest = none.split(asked)
    assert not head.any()
    got = np.zeros(len(asked))
    for row, gram, times in rest:
        for r, g, n in zip(row, gram, times, strict=True):
            mine = np.array(sorted(x for x in grams if lm._route(x) == lm._route(int(g))), np.int64)
            got[r] += n * lm.Tail(low, mine, np.array([grams[int(x)] for x in mine], np.int64), order).logp(np.array([g]))[0]
    assert got == pytest.approx(whole.score(asked), rel=1e-5)
    empty = [(np.zeros(0, np.int64), np.zeros(0))] * lm.NEAR
    assert lm.Tail(empty, np.zeros(0, np.int64), np.zeros(0), 5).logp(np.array([5]))[0] == pytest.approx(-math.log10(257))


def test_short_items_are_found_whatever_stands_beside_them():
    """Each of 400 one-shingle items stands in its own long document; a sketch lost some of them to their neighbours."""
    rng = random.Random(5)
    vocabulary = [f"w{i}" for i in range(3000)]
    draw = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    items = [draw(5 + i % 3) for i in range(400)]
    docs = [draw(100) + item + draw(100) for item in items]
    index = decontaminate.Index(list(range(400)), [" ".join(i) for i in items])
    got = {(r, i) for r, i, _ in index.search(pa.array([" ".join(x) for x in docs]), 0.8)}
    assert {(i, i) for i in range(400)} <= got


# near-duplicates


def test_samples_agree_as_often_as_weighted_jaccard_says():
    rng = np.random.default_rng(0)
    agree, true = [], []
    for _ in range(60):
        pool = np.unique(rng.integers(0, 2**63, 260, dtype=np.int64).view(np.uint64))
        idf = neardup.Idf(pool[::2], np.round(rng.uniform(1, 2, len(pool[::2])) * 8) / 8)
        one, two = pool[:200], pool[60:260]
        n = {int(x): int(rng.integers(1, 3)) for x in pool}
        value = dict(zip(idf.common.tolist(), idf.value.tolist(), strict=True))
        w = [np.array([n[int(x)] * value.get(int(x), neardup.RARE) for x in r]) for r in (one, two)]
        v, counts = np.concatenate([one, two]), np.array([n[int(x)] for r in (one, two) for x in r])
        assert idf.weights(v, counts).tolist() == np.concatenate(w).tolist()
        _, bits = neardup.Sampler(idf).bands(v, counts, np.array([0, len(one), len(v)]))
        agree.append((bits[0] == bits[1]).mean())
        true.append(neardup.weighted_jaccard(one, w[0], two, w[1]))
    assert np.mean(agree) == pytest.approx(np.mean(true), abs=0.03)


def test_weighted_jaccard_by_hand():
    a = np.array([1, 2, 3], np.uint64)
    assert neardup.weighted_jaccard(a, np.array([1.0, 2, 1]), a[1:], np.array([1.0, 3])) == 2 / 6
    assert neardup.weighted_jaccard(a[:0], np.zeros(0), a[:0], np.zeros(0)) == 1.0


def test_each_row_has_one_hub_at_most():
    bits = np.random.default_rng(1).integers(0, 256, (1, 56), dtype=np.uint8).repeat(500, 0)
    noise = np.random.default_rng(2).random(bits.shape) < 0.07
    bits = np.where(noise, 255 - bits, bits)
    pairs, hubs = neardup._hubs(np.arange(500), bits)
    assert len({a for a, _ in pairs}) == len(pairs) < 500 and {a for a, _ in pairs} | set(hubs) == set(range(500))
    assert all(b < a and b in hubs and (bits[a] == bits[b]).mean() >= neardup.MAYBE for a, b in pairs)


@pytest.mark.parametrize("sides", [1, 2])
def test_cell_links_equal_brute_force(sides):
    """Every two rows of different classes that agree and meet here first are in one class if alike."""
    rng = np.random.default_rng(3)
    base = np.sort(rng.integers(0, 2**60, 40).astype(np.uint64))
    rows, bands = [], []
    for i in range(60):
        v = np.unique(np.where(rng.random(40) < 0.1, rng.integers(0, 2**60, 40).astype(np.uint64), base))
        rows.append((v, 1.0 + (v % 2)))
        bands.append([5 if rng.random() < 0.1 else 100 + i, 6, 7])
    roots, side = rng.integers(0, 50, 60), np.arange(60) % sides
    cell = neardup._Cell((6, 0, sides - 1))
    for i, (v, w) in enumerate(rows):
        cell.add(i, roots[i], side[i], bytes(56), bands[i], v, w)
    links = cell.links(0.7)
    assert len(links) < 60

    def classes(pairs):
        up = roots.tolist()
        for a, b in pairs:
            up = [up[b] if u == up[a] else u for u in up]
        return up

    want = [(a, b) for a in range(60) for b in range(a) if (sides == 1 or side[a] != side[b]) and bands[a][0] != bands[b][0] and neardup.weighted_jaccard(*rows[a], *rows[b]) >= 0.7]
    one, two = classes(links), classes(want)
    assert len(want) > 60 and len(set(zip(one, two, strict=True))) == len(set(one)) == len(set(two))


def test_crc_of_pieces():
    ids = struct.pack("<3I", 5, 6, 2)
    assert zlib.crc32(ids[:8]) == zlib.crc32(struct.pack("<2I", 5, 6))
