"""Toxicity: a weighted finite-state grammar over matched clauses.

A first transducer (``Matcher``) reads words and writes classes with weights: it
holds patterns of one or more words, learned insults (words, pairs of words and
stems, weighted by log-odds), fixed threats (verbs, and phrases that outweigh
them), targets, negations and reporting verbs, and writes the heaviest pattern
that ends at a word. Three more rewrite the classes and carry factors: one for
reported speech (what follows a reporting verb counts less), one for negation
(what stands within three words after a negation counts less), one for targets (a
threat counts in full only near a target, an insult somewhat more). They are
composed once into one machine, which the first one feeds. A clause that holds a
match runs through it; its weight is the sum of its matches' weights times
their factors. A document's score is the logistic of its clauses' weights,
calibrated on the training rows.

The patterns are learned on at most ``SAMPLE`` labelled documents (a documented
bound; rows that share an id share its place in it) by sequential covering: the
word, stem or pair that covers most toxic documents not covered yet, with hardly
any clean ones, comes next, single words first; words that mark a fair share of
toxic documents by themselves are added. They are learned by one task, which
keeps the texts on its disk and their marks by ranges of the hash, a range in
memory at a time, so what it holds follows the slices and the marks that recur
in toxic documents, not the length of the texts.

Nulls: a null text counts as empty and gets the score of no match; a null
doc_id is scored, not held out and never learned from. Repeated rows are scored
each; an id with several labels takes the largest. Without toxic training rows
the lexicon has only its fixed lists. Empty tables give empty results; other
columns are ignored by scores and kept by ``keep``.
"""

from __future__ import annotations

import os
import re
import tempfile
from collections.abc import Iterator
from contextlib import ExitStack
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankstream.llm.common import fold, training_texts
from rankstream.llm.textkernel import LOWER, SLICE_BYTES, WORD, mix, prefix_sums, runs, slices, span_hash

U = np.uint64
SAMPLE = 8192
CUT = 0.7
FOLDS, HELD = 3, 1
STEMS = (4, 5, 6)
PAIR = 99
#: Bytes of toxic text whose marks are counted at once.
PART_BYTES = 4 << 20
THREAT_WEIGHT = 3.0
# Word lists of the grammar.
THREATS = ["kill", "murder", "hurt", "strangle", "shoot", "stab", "töten", "umbringen", "tuer", "frapper", "matar", "golpear"]
PHRASES = {"will kill": 5.0, "kill you": 5.0, "hurt you": 5.0, "hunt you down": 5.0, "beat you up": 4.0, "bring dich um": 5.0, "te voy a matar": 5.0, "vais te tuer": 5.0, "vas a morir": 5.0, "wirst sterben": 5.0, "vas mourir": 5.0, "deserve to die": 5.0}
TARGETS = ["you", "your", "he", "she", "they", "them", "him", "her", "du", "dich", "ihr", "tu", "te", "vous", "usted", "ustedes"]
NEGATIONS = ["not", "never", "nobody", "isn", "aren", "wasn", "nicht", "kein", "niemals", "jamais", "nunca"]
REPORTS = ["said", "says", "wrote", "quoted", "claimed", "sagte", "schrieb", "écrivit", "dijo", "escribió"]
_END = re.compile(rb"[.!?;\n]")
_WORDS = re.compile(rb"[0-9a-z\x80-\xff]+")
INSULT, THREAT, TARGET, NEGATION, REPORT, OTHER = "ITPNRO"


@dataclass
class Transducer:
    """A sequential transducer: (state, symbol) -> (symbol out, factor, state); state 0 starts."""

    arcs: dict[tuple[int, str], tuple[str, float, int]]
    alphabet: str = INSULT + THREAT + TARGET + NEGATION + REPORT + OTHER

    def compose(self, then: Transducer) -> Transducer:
        """Feed this machine's output to ``then``; reachable pairs of states only."""
        number, todo, arcs = {(0, 0): 0}, [(0, 0)], {}
        while todo:
            pair = todo.pop()
            for symbol in self.alphabet:
                mid, one, a = self.arcs[pair[0], symbol]
                out, two, b = then.arcs[pair[1], mid]
                if (a, b) not in number:
                    number[a, b] = len(number)
                    todo.append((a, b))
                arcs[number[pair], symbol] = (out, one * two, number[a, b])
        return Transducer(arcs, self.alphabet)

    def factors(self, symbols: str) -> list[float]:
        state, out = 0, []
        for s in symbols:
            _, factor, state = self.arcs[state, s]
            out.append(factor)
        return out


def _scope(opens: str, factor: float, span: int) -> Transducer:
    """After an opening symbol, matches in the next ``span`` words get the factor (0: to the clause's end)."""
    last = span or 1
    arcs = {}
    for state in range(last + 1):
        for s in Transducer.alphabet:
            inside = state > 0 and s in INSULT + THREAT
            ahead = last if s == opens else state if not span else max(state - 1, 0)
            arcs[state, s] = (s, factor if inside else 1.0, ahead)
    return Transducer(arcs)


def _targeting(span: int = 4) -> Transducer:
    """A threat with a target among the ``span`` words before it counts in full, an insult a little more."""
    arcs = {}
    for state in range(span + 1):
        for s in Transducer.alphabet:
            factor = {THREAT: 1.0 if state else 0.3, INSULT: 1.2 if state else 1.0}.get(s, 1.0)
            arcs[state, s] = (s, factor, span if s == TARGET else max(state - 1, 0))
    return Transducer(arcs)


def grammar() -> Transducer:
    return _scope(REPORT, 0.7, 0).compose(_scope(NEGATION, 0.7, 3)).compose(_targeting())


class Matcher:
    """A transducer from words to (class, weight), over patterns of one or more words.

    Reading a word moves to the longest beginning of a pattern that the last words
    are, and writes the heaviest pattern that ends there.
    """

    def __init__(self, patterns: dict[tuple[bytes, ...], tuple[str, float]]):
        self.arcs: list[dict[bytes, int]] = [{}]
        self.out: list[tuple[str, float]] = [(OTHER, 0.0)]
        for words, said in patterns.items():
            state = 0
            for w in words:
                if w not in self.arcs[state]:
                    self.arcs[state][w] = len(self.arcs)
                    self.arcs.append({})
                    self.out.append((OTHER, 0.0))
                state = self.arcs[state][w]
            self.out[state] = max(self.out[state], said, key=lambda x: (x[1], x[0] != OTHER))
        # Breadth first: where a state's words have no arc, its longest proper ending is asked.
        self.back, todo = [0] * len(self.arcs), list(self.arcs[0].values())
        for state in todo:
            for w, to in self.arcs[state].items():
                self.back[to] = self.step(self.back[state], w)
                if self.out[self.back[to]][1] > self.out[to][1] or self.out[to][0] == OTHER:
                    self.out[to] = self.out[self.back[to]]
                todo.append(to)

    def step(self, state: int, word: bytes) -> int:
        while word not in self.arcs[state] and state:
            state = self.back[state]
        return self.arcs[state].get(word, 0)


@dataclass
class Model:
    """insults: word, words with spaces between, or stem followed by ``*`` -> weight; calibration of the logistic."""

    insults: dict[str, float] = field(default_factory=dict)
    slope: float = 1.0
    shift: float = -3.0


class Scanner:
    def __init__(self, model: Model):
        self.model, self.machine = model, grammar()
        said = {tuple(k.encode("utf-8", "surrogateescape").split()): (INSULT, v) for k, v in model.insults.items() if not k.endswith("*")}
        self.stems = {k[:-1].encode("utf-8", "surrogateescape"): v for k, v in model.insults.items() if k.endswith("*")}
        patterns = {(w.encode(),): (c, THREAT_WEIGHT if c == THREAT else 0.0) for c, words in ((REPORT, REPORTS), (NEGATION, NEGATIONS), (TARGET, TARGETS), (THREAT, THREATS)) for w in words}
        patterns |= {tuple(k.encode().split()): (THREAT, v) for k, v in PHRASES.items()} | said
        self.matcher = Matcher(patterns)
        # What makes a clause worth reading: any pattern's last word, for words in a row the last two.
        ends = {p[-1:] if len(p) == 1 else p[-2:] for p, (c, _) in patterns.items() if c in INSULT + THREAT}
        wanted = [(0, _one(p[0])) for p in ends if len(p) == 1] + [(len(s), _one(s)) for s in self.stems] + [(PAIR, _two(_one(p[0]), _one(p[1]))) for p in ends if len(p) == 2]
        self.lengths = sorted({n for n, _ in wanted})
        self.tables, self.exact = {}, {}
        for n in self.lengths:
            self.exact[n] = np.array(sorted(h for m, h in wanted if m == n), U)
            self.tables[n] = np.zeros(1 << 16, bool)
            self.tables[n][(self.exact[n] & U(0xFFFF)).astype(np.int64)] = True

    def _classes(self, raw: bytes) -> tuple[str, list[float]]:
        state, end, symbols, weights = 0, 0, [], []
        for m in _WORDS.finditer(raw):
            # Words of a pattern stand one blank apart.
            state = self.matcher.step(state if raw[end : m.start()] == b" " else 0, m.group())
            end = m.end()
            symbol, weight = self.matcher.out[state]
            stem = max((self.stems.get(m.group()[:n], 0.0) for n in STEMS if len(m.group()) >= n), default=0.0)
            symbol, weight = (INSULT, stem) if stem > weight else (symbol, weight)
            symbols.append(symbol)
            weights.append(weight)
        return "".join(symbols), weights

    def clause(self, raw: bytes) -> float:
        symbols, weights = self._classes(raw)
        return sum(w * f for w, f in zip(weights, self.machine.factors(symbols), strict=True))

    def weights(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(weight, matched clauses) of each text."""
        out, clauses = np.zeros(len(column)), np.zeros(len(column), np.int32)
        for at, data, offsets in slices(column):
            to = at + len(offsets) - 1
            out[at:to], clauses[at:to] = self.weigh(data, offsets)
        return out, clauses

    def weigh(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """``weights`` of one slice."""
        out, clauses = np.zeros(len(offsets) - 1), np.zeros(len(offsets) - 1, np.int32)
        if not len(data) or not self.lengths:
            return out, clauses
        low = LOWER[data]
        start, end = runs(WORD[low], offsets)
        sums, hit = prefix_sums(low), np.zeros(len(start), bool)
        for n in self.lengths:
            if n == PAIR:
                long = np.flatnonzero(start[1:] == end[:-1] + 1) + 1
                long = long[low[start[long] - 1] == 32]
                whole = span_hash(sums, start, end)
                h = _two(whole[long - 1], whole[long])
            elif n:
                long = np.flatnonzero(end - start >= n)
                h = span_hash(sums, start[long], start[long] + n)
            else:
                long, h = np.arange(len(start)), span_hash(sums, start, end)
            maybe = np.flatnonzero(self.tables[n][(h & U(0xFFFF)).astype(np.int64)])
            hit[long[maybe[np.isin(h[maybe], self.exact[n])]]] = True
        spots = start[np.flatnonzero(hit)]
        rows, raw, done = np.searchsorted(offsets, spots, "right") - 1, low.tobytes(), -1
        for row, spot in zip(rows.tolist(), spots.tolist(), strict=True):
            if spot < done:
                continue
            a = max([int(offsets[row]), *(raw.rfind(c, int(offsets[row]), spot) + 1 for c in (b".", b"!", b"?", b";", b"\n"))])
            m = _END.search(raw, spot, int(offsets[row + 1]))
            done = m.start() if m else int(offsets[row + 1])
            out[row] += self.clause(raw[a:done])
            clauses[row] += 1
        return out, clauses

    def scores(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        weight, clauses = self.weights(column)
        return 1 / (1 + np.exp(-np.clip(self.model.slope * weight + self.model.shift, -35, 35))), clauses


def _two(a, b):
    with np.errstate(over="ignore"):
        return mix(a * U(0xD6E8FEB86659FD93) + b + U(1))


def _one(word: bytes) -> np.uint64:
    data = np.frombuffer(word, np.uint8)
    return span_hash(prefix_sums(data), np.array([0]), np.array([len(data)]))[0]


def _marks(data: np.ndarray, offsets: np.ndarray):
    """For each row its distinct marks (whole words, stems and pairs of words), as hashes, and a place of each: (row, hash, start, length, is stem)."""
    low = LOWER[data]
    start, end = runs(WORD[low], offsets)
    sums, row = prefix_sums(low), np.searchsorted(offsets, start, "right") - 1
    parts = []
    for n in (0, *STEMS):
        sel = np.flatnonzero(end - start > n) if n else np.arange(len(start))
        stop = start[sel] + n if n else end[sel]
        h = span_hash(sums, start[sel], stop) + U(n)
        parts.append((row[sel], mix(h), start[sel], stop - start[sel], np.full(len(sel), n > 0)))
    whole = span_hash(sums, start, end)
    sel = np.flatnonzero((start[1:] == end[:-1] + 1) & (row[1:] == row[:-1]))
    sel = sel[low[end[sel]] == 32]
    parts.append((row[sel], mix(_two(whole[sel], whole[sel + 1]) + U(PAIR)), start[sel], end[sel + 1] - start[sel], np.zeros(len(sel), bool)))
    cols = [np.concatenate(c) for c in zip(*parts, strict=True)]
    _, i = np.unique(mix(cols[1] + cols[0].astype(U) * U(0x9E3779B97F4A7C15)), return_index=True)
    return [c[i] for c in cols]


class Texts:
    """Labelled texts in a file of the worker's own disk, read in slices."""

    def __init__(self, file):
        self.file, self.ids, self.labels, self.lengths = file, [], [], []

    def add(self, ids: list, labels: list, column: pa.Array) -> None:
        for _, data, offsets in slices(column):
            self.file.write(data)
            self.lengths += np.diff(offsets).tolist()
        self.ids += ids
        self.labels += labels

    def settle(self) -> Texts:
        """The rows in order of their ids from now on."""
        self.file.flush()
        length = np.array(self.lengths, np.int64)
        by = np.array(sorted(range(len(self.ids)), key=self.ids.__getitem__), np.int64)
        self.label, self.length, self.start = np.array(self.labels, bool)[by], length[by], (np.cumsum(length) - length)[by]
        return self

    def read(self, rows: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(rows, bytes, offsets) for runs of whole rows of about ``SLICE_BYTES``."""
        at, ends = 0, np.cumsum(self.length[rows])
        while at < len(rows):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + SLICE_BYTES, "right")))
            mine = rows[at:to]
            raw = b"".join(os.pread(self.file.fileno(), int(n), int(a)) for a, n in zip(self.start[mine], self.length[mine], strict=True))
            yield mine, np.frombuffer(raw, np.uint8), np.concatenate([[0], np.cumsum(self.length[mine])])
            at = to


def _recurring(texts: Texts, rows: np.ndarray, support: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(marks of ``support`` of the rows or more, in order, rows that hold each, those rows one mark after another)."""
    parts = 1 + int(texts.length[rows].sum()) // PART_BYTES
    kind, found, df, members = np.dtype([("mark", U), ("row", np.int32)]), [], [], []
    with ExitStack() as stack:
        files = [stack.enter_context(tempfile.TemporaryFile()) for _ in range(min(parts, 256))]
        for mine, data, offsets in texts.read(rows):
            row, mark = _marks(data, offsets)[:2]
            pairs = np.empty(len(mark), kind)
            pairs["mark"], pairs["row"] = mark, mine[row]
            part = ((mark >> U(32)) * U(len(files))) >> U(32)  # by ranges: parts in order are marks in order
            pairs = pairs[np.argsort(part, kind="stable")]
            ends = np.cumsum(np.bincount(part.astype(np.int64), minlength=len(files)))
            for file, piece in zip(files, np.split(pairs, ends[:-1]), strict=True):
                file.write(piece)
        for file in files:
            file.seek(0)
            pairs = np.frombuffer(file.read(), kind)
            by = np.argsort(pairs["mark"], kind="stable")
            mark = pairs["mark"][by]
            first = np.flatnonzero(np.append(True, mark[1:] != mark[:-1])[: len(mark)])
            n = np.diff(np.append(first, len(mark)))
            found.append(mark[first[n >= support]])
            df.append(n[n >= support])
            members.append(pairs["row"][by[np.repeat(n >= support, n)]])
    return np.concatenate(found), np.concatenate(df), np.concatenate(members)


def _named(texts: Texts, rows: np.ndarray, marks: np.ndarray) -> dict[int, tuple[bytes, bool]]:
    """(bytes, is stem) of the marks, which are in order and all stand in the rows."""
    name, open_ = {}, np.ones(len(marks), bool)
    for _, data, offsets in texts.read(rows):
        if not open_.any():
            break
        _, h, s, n, stem = _marks(data, offsets)
        at = np.minimum(np.searchsorted(marks, h), len(marks) - 1)
        raw = LOWER[data].tobytes()
        for i in np.flatnonzero((marks[at] == h) & open_[at]).tolist():
            name[int(h[i])] = (raw[s[i] : s[i] + n[i]], bool(stem[i]))
        open_[at[marks[at] == h]] = False
    return name


def learn(texts: list[tuple[int, str]], most: int = 400) -> Model:
    """Lexicon and calibration from (label, text)."""
    with tempfile.TemporaryFile() as file:
        held = Texts(file)
        held.add(list(range(len(texts))), [y for y, _ in texts], pa.array([t for _, t in texts], pa.large_string()))
        return learn_from(held.settle(), most)


def _calibrated(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """(slope, shift) of the logistic, with a ridge towards (2, -3) so that separable data end somewhere."""

    def loss(w):
        z = w[0] * x + w[1]
        return (np.logaddexp(0, z) - y * z).sum() + 0.05 * ((w[0] - 2) ** 2 + (w[1] + 3) ** 2)

    w = np.array([0.0, -3.0])
    now = loss(w)
    for _ in range(200):
        p = 1 / (1 + np.exp(-np.clip(w[0] * x + w[1], -35, 35)))
        v = p * (1 - p)
        grad = np.array([((p - y) * x).sum() + 0.1 * (w[0] - 2), (p - y).sum() + 0.1 * (w[1] + 3)])
        hess = np.array([[(v * x * x).sum() + 0.1, (v * x).sum()], [(v * x).sum(), v.sum() + 0.1]])
        step = np.linalg.solve(hess, grad)
        # A whole Newton step may overshoot and never come back: halve it until it gains.
        while (then := loss(w - step)) > now and np.abs(step).max() > 1e-12:
            step = step / 2
        if then >= now:
            break
        w, now = w - step, then
    return w


def learn_from(texts: Texts, most: int = 400) -> Model:
    toxic, clean = np.flatnonzero(texts.label), np.flatnonzero(~texts.label)
    n1, n0 = len(toxic), len(clean)
    model = Model()
    if not n1 or not n0:
        return model
    support = max(2, round(0.004 * n1))
    found, df1, row = _recurring(texts, toxic, support)
    df0 = np.zeros(len(found), np.int64)
    for _, data, offsets in texts.read(clean if len(found) else clean[:0]):
        h = _marks(data, offsets)[1]
        at = np.minimum(np.searchsorted(found, h), len(found) - 1)
        df0 += np.bincount(at[found[at] == h], minlength=len(found))
    # A mark must be at least twenty times as likely in toxic documents.
    good = (df0 / n0 <= 0.05 * df1 / n1) & (df0 <= np.maximum(1, 0.02 * df1))
    name, ends = _named(texts, toxic, found[good]), np.cumsum(df1)
    members = {int(j): row[ends[j] - df1[j] : ends[j]] for j in np.flatnonzero(good)}
    order = sorted(members, key=lambda j: (-len(members[j]), b" " in name[int(found[j])][0], name[int(found[j])][1], -len(name[int(found[j])][0])))
    covered, chosen = np.zeros(n1 + n0, bool), []
    while members and len(chosen) < most:
        # Gains only fall, so those of candidates below the best so far need no recount.
        best, gain = None, 0
        for j in (j for j in order if j in members):
            if len(members[j]) <= gain:
                break
            new = int((~covered[members[j]]).sum())
            if new > gain:
                best, gain = j, new
        if best is None or gain < support:
            break
        chosen.append(best)
        covered[members.pop(best)] = True
    chosen += [j for j in members if df1[j] >= max(support, 0.03 * n1) and not name[int(found[j])][1] and b" " not in name[int(found[j])][0] and df0[j] == 0]
    for j in chosen:
        text, stem = name[int(found[j])]
        model.insults[text.decode("utf-8", "surrogateescape") + "*" * stem] = float(np.log((df1[j] + 0.5) / (n1 + 1)) - np.log((df0[j] + 0.5) / (n0 + 1)))
    scanner = Scanner(model)
    x = np.concatenate([scanner.weigh(data, offsets)[0] for _, data, offsets in texts.read(np.arange(n1 + n0))])
    w = _calibrated(np.minimum(x, 20.0) / 5, texts.label.astype(float))
    model.slope, model.shift = float(w[0]) / 5, float(w[1])
    return model


def _train(batches):
    with tempfile.TemporaryFile() as file:
        texts = Texts(file)
        for batch in batches:
            texts.add(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2))
        model = learn_from(texts.settle())
    yield pa.RecordBatch.from_arrays([pa.array([[k.encode("utf-8", "surrogateescape") for k in model.insults]], pa.list_(pa.binary())), pa.array([list(model.insults.values())], pa.list_(pa.float64())), pa.array([model.slope]), pa.array([model.shift])], names=["marks", "weights", "slope", "shift"])


def train(documents: DataFrame, labels: DataFrame, column: str = "toxic", folds: int = FOLDS, held: int = HELD, sample: int = SAMPLE) -> Model:
    texts = training_texts(documents, labels, column, folds, held, sample)
    row = texts.repartition(1).mapInArrow(_train, "marks array<binary>, weights array<double>, slope double, shift double").first()
    if not row:
        return Model()
    return Model({bytes(k).decode("utf-8", "surrogateescape"): w for k, w in zip(row["marks"], row["weights"], strict=True)}, row["slope"], row["shift"])


def score(documents: DataFrame, model: Model, folds: int = FOLDS, held: int = HELD, cut: float = CUT) -> DataFrame:
    """(doc_id, held_out, score, predicted, clauses) of every row."""
    sent = documents.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        scanner = Scanner(sent.value)
        for batch in batches:
            got, clauses = scanner.scores(batch.column(2))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(got), pa.array((got >= cut).astype(np.int32)), pa.array(clauses)], names=["doc_id", "held_out", "score", "predicted", "clauses"])

    slim = documents.select(F.col("doc_id").cast("long").alias("doc_id"), (fold(F.col("doc_id"), folds) == held).alias("held_out"), F.col("text").cast("string").alias("text"))
    return slim.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int, clauses int")


def keep(documents: DataFrame, model: Model, cut: float = CUT) -> DataFrame:
    """The rows, with all their columns, whose score stays below the cut."""
    sent, at = documents.sparkSession.sparkContext.broadcast(model), documents.columns.index("text")

    def run(batches):
        scanner = Scanner(sent.value)
        for batch in batches:
            yield batch.filter(pa.array(scanner.scores(batch.column(at))[0] < cut))

    return documents.mapInArrow(run, documents.schema)
