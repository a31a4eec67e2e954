"""Quantiles of streams: running, by window, by session, live histograms and tails."""

from __future__ import annotations

import pickle
import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from rankstream import sizing
from rankstream.buffers import Sketch, output
from rankstream.sizing import rational, target_rank

VERSION = 1
_STATE = "version int, body binary"


def to_bytes(sketch: object) -> bytes:
    """State with a version tag, so that a later layout can tell an older one after a restart."""
    return bytes([VERSION]) + zlib.compress(pickle.dumps(sketch), 1)


def from_bytes(body: bytes):
    if body[0] != VERSION:
        raise ValueError(f"state of version {body[0]} can't be read by version {VERSION}")
    return pickle.loads(zlib.decompress(body[1:]))


def _stateful(df: DataFrame, keys: Sequence[str], col: str, make, fold, emit, schema: str, timeout=GroupStateTimeout.NoTimeout, on_timeout: bool = False, time: str | None = None) -> DataFrame:
    """One value of state a key; ``emit`` gives a key's rows after each batch that has rows of it, or when its time is up."""
    nkeys = len(keys)

    def run(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            _, body = state.get
            state.remove()
            yield emit(key, from_bytes(bytes(body)))
            return
        held = from_bytes(bytes(state.get[1])) if state.exists else make(key)
        late = 0
        for frame in frames:
            late = max(late, int(frame["__until"].max()) if "__until" in frame else 0)
            held = fold(held, frame["v"].dropna().to_numpy())
        state.update((VERSION, to_bytes(held)))
        if on_timeout:
            state.setTimeoutTimestamp(max(late, state.getCurrentWatermarkMs() + 1))
        else:
            yield emit(key, held)

    extra = [F.col("__until")] if "__until" in df.columns else []
    # The time column carries the watermark, so it must reach the grouping.
    slim = df.select(*keys, F.col(col).cast("double").alias("v"), *extra, *([time] if time else []))
    grouped = slim.groupBy(*keys)
    assert nkeys
    return grouped.applyInPandasWithState(run, schema, _STATE, "append" if on_timeout else "update", timeout)


def _sketch_parts(layout, wanted):
    def make(key):
        return Sketch(layout.b, layout.k, layout.h, zlib.crc32(repr(key).encode()))

    def fold(s, values):
        s.update(values)
        return s

    def answers(s):
        return s.quantiles(wanted)

    return make, fold, answers


def _key_types(df: DataFrame, keys: Sequence[str]) -> str:
    return ", ".join(f"{k} {df.schema[k].dataType.simpleString()}" for k in keys)


def running_quantiles(df: DataFrame, key: str, col: str, phis: Sequence, eps, delta: float = 1e-4) -> DataFrame:
    """(key, phi, value, n) after each trigger, for keys with new rows; state is kept, never reset. State: b k elements a key."""
    layout = sizing.solve(float(rational(eps)), delta, max(1, len(phis)))
    wanted = [rational(p) for p in phis]
    make, fold, answers = _sketch_parts(layout, wanted)

    def emit(k, s):
        return pd.DataFrame({key: [k[0]] * len(wanted), "phi": [float(p) for p in wanted], "value": [None if x is None else float(x) for x in answers(s)], "n": [s.n] * len(wanted)})

    return _stateful(df, [key], col, make, fold, emit, f"{_key_types(df, [key])}, phi double, value double, n long")


def live_histogram(df: DataFrame, key: str, col: str, buckets: int, eps, delta: float = 1e-4) -> DataFrame:
    """(key, bounds, n): an equi-depth histogram of all rows so far, valid after every trigger."""
    layout = sizing.grid_layout(float(rational(eps)), delta)
    wanted = [rational(f"{i}/{buckets}") for i in range(1, buckets)]
    make, fold, answers = _sketch_parts(layout, wanted)

    def emit(k, s):
        return pd.DataFrame({key: [k[0]], "bounds": [[float(x) for x in answers(s)] if s.n else []], "n": [s.n]})

    return _stateful(df, [key], col, make, fold, emit, f"{_key_types(df, [key])}, bounds array<double>, n long")


def tail_running(df: DataFrame, key: str, col: str, phi, eps, delta: float = 1e-4, seed: int = 0) -> DataFrame:
    """(key, phi, value, n, sampled): an extreme quantile of all rows so far, from the s least random draws. State: s draws a key."""
    f, e = rational(phi), rational(eps)
    s, _ = sizing.tail_kl(float(min(f, 1 - f)), float(e), delta)

    def make(k):
        return {"n": 0, "draws": np.zeros(0), "values": np.zeros(0), "seed": zlib.crc32(repr((seed, k)).encode())}

    def fold(held, values):
        rng = np.random.default_rng([held["seed"], held["n"]])
        draws, kept = np.concatenate([held["draws"], rng.random(len(values))]), np.concatenate([held["values"], values])
        if len(draws) > s:
            near = np.argpartition(draws, s)[:s]
            draws, kept = draws[near], kept[near]
        return {**held, "n": held["n"] + len(values), "draws": draws, "values": kept}

    def emit(k, held):
        m = len(held["values"])
        value = float(np.sort(held["values"])[target_rank(f, m) - 1]) if m else None
        return pd.DataFrame({key: [k[0]], "phi": [float(f)], "value": [value], "n": [held["n"]], "sampled": [m]})

    return _stateful(df, [key], col, make, fold, emit, f"{_key_types(df, [key])}, phi double, value double, n long, sampled int")


def tumbling_quantiles(df: DataFrame, time: str, col: str, width: str, lateness: str, phis: Sequence, eps, delta: float = 1e-4, slide: str | None = None) -> DataFrame:
    """(start, phi, value, n) of each window, tumbling or sliding, once the watermark has passed its end; later rows are dropped by the watermark."""
    layout = sizing.solve(float(rational(eps)), delta, max(1, len(phis)))
    wanted = [rational(p) for p in phis]
    make, fold, answers = _sketch_parts(layout, wanted)

    def emit(k, s):
        return pd.DataFrame({"start": [k[0]] * len(wanted), "phi": [float(p) for p in wanted], "value": [None if x is None else float(x) for x in answers(s)], "n": [s.n] * len(wanted)})

    placed = df.withWatermark(time, lateness).withColumn("__w", F.window(time, width, slide) if slide else F.window(time, width))
    placed = placed.select(F.col("__w.start").alias("start"), F.unix_millis("__w.end").alias("__until"), F.col(col).alias(col), F.col(time))
    return _stateful(placed, ["start"], col, make, fold, emit, "start timestamp, phi double, value double, n long", GroupStateTimeout.EventTimeTimeout, True, time)


def with_session(df: DataFrame, time: str, gap: str, by: Sequence[str] = ()) -> DataFrame:
    """Rows of a batch with ``start``, the first time of their session: rows of a key that follow each other within ``gap``.

    Sessions are found by Spark's session windows, which merge partial sessions,
    and meet their rows by key and by the day they touch, so no key's rows have
    to be sorted in one task unless they are one session.
    """
    spans = df.groupBy(*by, F.session_window(time, gap).alias("__s")).agg(F.count("*").alias("__n")).select(*by, F.col("__s.start").alias("start"), F.col("__s.end").alias("__end"))
    day = lambda c: F.floor(F.unix_timestamp(c) / 86400)
    spans = spans.withColumn("__day", F.explode(F.sequence(day("start"), day("__end"))))
    rows = df.withColumn("__day", day(F.col(time).cast("timestamp")))
    met = rows.join(spans, [*by, "__day"]).where((F.col(time) >= F.col("start")) & (F.col(time) < F.col("__end")))
    return met.drop("__day", "__end")


def session_quantiles(df: DataFrame, time: str, col: str, gap: str, phis: Sequence, eps, delta: float = 1e-4, by: Sequence[str] = ()) -> DataFrame:
    """(keys, start, column, phi, value, n, ...) of each session of a batch, by the sketch and with its guarantee."""
    from rankstream.operators.sketch import approx_quantiles

    return approx_quantiles(with_session(df.where(F.col(col).isNotNull()), time, gap, by), col, phis, eps, delta, [*by, "start"])


def session_running(df: DataFrame, key: str, time: str, col: str, gap_s: int, lateness: str, phis: Sequence, eps, delta: float = 1e-4) -> DataFrame:
    """(key, start, phi, value, n) of each session of a stream once the watermark has passed its end, by sketches.

    State: of each open session its first and last time and its sketches. A row
    that falls between two open sessions joins them; their sketches then answer
    together, for which the layout has room. Rows beyond the watermark are dropped.
    """
    layout = sizing.solve(float(rational(eps)), delta, max(1, len(phis)), h_merge=2)
    wanted, gap = [rational(p) for p in phis], int(gap_s * 1_000_000)
    columns = [key, "start", "phi", "value", "n"]

    def add(open_: list, at: np.ndarray, values: np.ndarray, seed: int) -> list:
        order = np.argsort(at, kind="stable")
        at, values = at[order], values[order]
        for piece in np.split(np.arange(len(at)), np.flatnonzero(np.diff(at) >= gap) + 1):
            if not len(piece):
                continue
            first, last = int(at[piece[0]]), int(at[piece[-1]])
            near = [s for s in open_ if s[0] - gap < last and first < s[1] + gap]
            open_ = [s for s in open_ if s not in near]
            own = near[0][2][0] if near else Sketch(layout.b, layout.k, layout.h, zlib.crc32(repr((seed, first)).encode()))
            known = values[piece]
            own.update(known[~np.isnan(known)])
            rest = [x for i, s in enumerate(near) for x in (s[2][1:] if not i else s[2])]
            open_.append((min([first, *(s[0] for s in near)]), max([last, *(s[1] for s in near)]), [own, *rest]))
        return open_

    def told(k, done: list) -> pd.DataFrame:
        rows = []
        for first, _, sketches in done:
            parts = [p for x in sketches for p in x.parts()]
            n = sum(x.n for x in sketches)
            rows += [(k[0], pd.Timestamp(first, unit="us"), float(p), float(v), n) for p, v in zip(wanted, output(parts, wanted), strict=True) if v is not None]
        return pd.DataFrame(rows, columns=columns)

    def run(k: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        open_ = from_bytes(bytes(state.get[1])) if state.exists else []
        now = state.getCurrentWatermarkMs() * 1000
        if not state.hasTimedOut:
            for frame in frames:
                open_ = add(open_, frame["__at"].to_numpy(), frame["v"].to_numpy(), zlib.crc32(repr(k).encode()))
        done = [s for s in open_ if s[1] + gap <= now]
        open_ = [s for s in open_ if s[1] + gap > now]
        if done:
            yield told(k, sorted(done, key=lambda s: s[0]))
        if open_:
            state.update((VERSION, to_bytes(open_)))
            state.setTimeoutTimestamp(max(min(s[1] for s in open_) + gap, now + 1000) // 1000)
        elif state.exists:
            state.remove()

    slim = df.withWatermark(time, lateness).select(key, time, F.unix_micros(F.col(time).cast("timestamp")).alias("__at"), F.col(col).cast("double").alias("v"))
    schema = f"{_key_types(df, [key])}, start timestamp, phi double, value double, n long"
    return slim.groupBy(key).applyInPandasWithState(run, schema, _STATE, "append", GroupStateTimeout.EventTimeTimeout)


def window_quantiles(df: DataFrame, time: str, col: str, width: str, phis: Sequence, eps, slide: str | None = None, gap: str | None = None, lateness: str = "1 hour", delta: float = 1e-4) -> DataFrame:
    """(start, finish, n, q0, q1, ...): tumbling, sliding (``slide``) or session (``gap``) windows, for streams and batches.

    Each pane is a Spark KLL-sized partial aggregate (percentile_approx with
    accuracy 1 / eps), which merges panes in the JVM; use ``tumbling_quantiles``
    for the sketch with this package's guarantee.
    """
    spans = F.session_window(time, gap) if gap else F.window(time, width, slide) if slide else F.window(time, width)
    source = df.withWatermark(time, lateness) if df.isStreaming else df
    accuracy = int(2 / float(rational(eps)))
    got = source.groupBy(spans.alias("w")).agg(F.count(col).alias("n"), F.percentile_approx(col, [float(rational(p)) for p in phis], accuracy).alias("q"))
    return got.select(F.col("w.start").alias("start"), F.col("w.end").alias("finish"), "n", *[F.get("q", F.lit(i)).alias(f"q{i}") for i in range(len(phis))])


def sliding_quantiles(df: DataFrame, time: str, col: str, width_s: int, slide_s: int, phis: Sequence, eps, delta: float = 1e-4) -> DataFrame:
    """(start, phi, value, n, ...) of sliding windows over a batch: one sketch a pane of ``slide_s`` seconds, and each window merges its panes' sketches, so rows are read once however much windows overlap."""
    from rankstream.operators.sketch import MERGE_BUFFERS, finish, layout_for, merged_sketches, partitions_bound

    if width_s % slide_s:
        raise ValueError("the width must be a multiple of the slide")
    count = width_s // slide_s
    # Room for the panes' own collectors and for their meeting in a window.
    layout, fan = layout_for(float(rational(eps)), delta, max(1, len(phis)), tasks=max(2000, partitions_bound(df)), more_levels=sizing.merge_height(count, MERGE_BUFFERS))
    pane = F.floor(F.unix_timestamp(F.col(time).cast("timestamp")) / slide_s).cast("long")
    panes = merged_sketches(df.select(pane.alias("pane"), F.col(col)), [col], layout, ["pane"], fan)
    every = panes.withColumn("start", F.explode(F.sequence(F.col("pane") - (count - 1), F.col("pane")))).withColumn("task", F.pmod(F.col("pane"), F.lit(1 << 30)).cast("int"))
    every = every.select("start", *[c for c in panes.columns if c not in ("pane", "task")], "task").select("start", "column", "task", *[c for c in panes.columns if c not in ("pane", "column", "task")])
    out = finish(every, layout, phis, ["start"], eps=eps, delta=delta)
    return out.withColumn("start", F.timestamp_seconds(F.col("start") * slide_s))


def windowed_agg(df: DataFrame, time: str, col: str, width: str, slide: str | None = None, gap: str | None = None, lateness: str = "1 hour") -> DataFrame:
    """(start, finish, n, total) by tumbling, sliding or session window."""
    spans = F.session_window(time, gap) if gap else F.window(time, width, slide) if slide else F.window(time, width)
    source = df.withWatermark(time, lateness) if df.isStreaming else df
    return source.groupBy(spans.alias("w")).agg(F.count("*").alias("n"), F.sum(col).alias("total")).select(F.col("w.start").alias("start"), F.col("w.end").alias("finish"), "n", "total")


def dedup(df: DataFrame, time: str, keys: Sequence[str], lateness: str = "1 hour") -> DataFrame:
    return df.withWatermark(time, lateness).dropDuplicatesWithinWatermark(list(keys)) if df.isStreaming else df.dropDuplicates(list(keys))


def join_static(stream: DataFrame, static: DataFrame, on: Sequence[str], how: str = "inner") -> DataFrame:
    return stream.join(static, list(on), how)


def join_stream(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, within: str, lateness: str = "1 hour") -> DataFrame:
    """Pairs of equal keys whose right time is at most ``within`` after the left; both sides have watermarks, so state is dropped."""
    a, b = left.withWatermark(left_time, lateness).alias("a"), right.withWatermark(right_time, lateness).alias("b")
    on = (F.col(f"a.{key}") == F.col(f"b.{key}")) & (F.col(f"b.{right_time}") >= F.col(f"a.{left_time}")) & (F.col(f"b.{right_time}") <= F.col(f"a.{left_time}") + F.expr(f"INTERVAL {within}"))
    return a.join(b, on)


def late_rows(query) -> int:
    """Rows that watermarks have dropped so far, from the query's progress."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p.get("stateOperators", []))
