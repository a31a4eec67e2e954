"""The registered queries and the pipeline against brute force, on the smallest tables and on awkward ones."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from rankstream.llm import common, decontaminate, entries, fingerprints, licence_texts, licences, lm, neardup, packing, quality, sharding, textkernel, toxicity, urls

DOCS = "doc_id long, text string, lang string, source string, n_chars long, shard int, score double, rid long, bands string, part int, `group` string"
LONG = "lorem ipsum dolor sit amet " * 9000
BASE = " ".join(f"token{i}" for i in range(60))
NEAR = BASE.replace("token59", "changed")
ROWS = [(1, BASE), (2, NEAR), (3, BASE), (4, None), (5, ""), (6, ""), (7, " \n\t "), (8, LONG), (8, LONG), (None, "no id here"), (9, "solo"), (10, "Released under the MIT License.\nmore text"), (11, "x" * 100_000), (12, "you idiot moron. " * 3), (13, None)]


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    d = tmp_path_factory.mktemp("odd")
    spark.createDataFrame([(i, t, "en", None, None, 1, 0.5, 3, "b", 0, "g") for i, t in ROWS], DOCS).coalesce(2).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (2, 1, 0), (2, 0, None), (12, 1, 1), (None, 1, 1), (5, 0, 0), (10, None, 0), (99, 1, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(0, " ".join(f"token{i}" for i in range(10, 40))), (1, None), (2, ""), (3, "solo"), (3, "solo")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    spark.createDataFrame([(1, "https://A.Example.NET/en/1", None), (2, None, None), (3, "nothing", None), (3, "http://example.net", ""), (4, "http://x.org/fr/2?q#f", ""), (None, "ftp://b.example.com/de/", ""), (5, "http://notexample.com/de/12", ""), (6, "http://org?/fr/", "")], "page_id long, url string, html string").write.parquet(f"{d}/pages.parquet")
    return str(d)


@pytest.fixture(scope="module")
def empty(spark, tmp_path_factory):
    d = tmp_path_factory.mktemp("empty")
    for name, schema in (("documents", DOCS), ("labels", "doc_id long, quality int, toxic int"), ("benchmark", "item_id long, text string"), ("pages", "page_id long, url string, html string")):
        spark.createDataFrame([], schema).write.parquet(f"{d}/{name}.parquet")
    return str(d)


@pytest.mark.parametrize("name", sorted(entries.queries()))
def test_empty_tables(spark, empty, name):
    assert entries.queries()[name](spark, empty).count() == 0


def test_pipeline_on_empty_tables(spark, empty):
    assert corpus_pipeline.run(spark, empty).count() == 0


@pytest.mark.parametrize("name", [n for n in sorted(entries.queries()) if n.split("_")[0] in ("op2", "op4", "op5", "op7", "op9", "op10")])
def test_one_row_a_document(spark, odd, name):
    got = entries.queries()[name](spark, odd)
    assert Counter(r["doc_id"] for r in got.collect()) == Counter(i for i, _ in ROWS)


def test_packing_covers_every_id(spark, odd):
    rows = packing.pack(spark.read.parquet(f"{odd}/documents.parquet"), with_ids=True).collect()
    coder = packing.WordEncoder(packing.tokenizer_path())
    want = Counter((i, len(b) // 4 + 1) for (i, t), b in ((x, next(coder.encode_many([x[1] or ""]))) for x in ROWS))
    total = Counter()
    for r in rows:
        assert zlib.crc32(r["ids"]) == r["ids_crc32"] and len(r["ids"]) == 4 * r["length"] and r["offset"] == 0 and r["length"] == 1 << r["bucket"] <= 4096
        total[r["doc_id"], r["doc_tokens"]] += r["length"]
    assert len({r["sequence_id"] for r in rows}) == len(rows)
    assert all(total[i, n] == n * c for (i, n), c in want.items()) and set(total) == set(want)


def test_sharding_is_even_and_gapless(spark, odd, sf_dir):
    for d in (odd, sf_dir):
        docs = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text").collect()
        rows = entries.op4_sharding(spark, d).collect()
        want = Counter((r["doc_id"], len((r["text"] or "").encode()) + 1, zlib.crc32((r["text"] or "").encode())) for r in docs)
        assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == want
        by = defaultdict(list)
        for r in rows:
            by[r["shard"]].append(r)
        assert all(sorted(x["slot"] for x in v) == list(range(len(v))) for v in by.values()) and set(by) <= set(range(16))
        key, nulls = {}, {r["doc_id"] for r in docs if r["text"] is None}
        for r in rows:  # equal texts stay together; null and empty are two groups
            assert r["doc_id"] in nulls or key.setdefault((r["size"], r["text_crc32"]), r["shard"]) == r["shard"]
    loads = [sum(x["size"] for x in v) for v in by.values()]
    assert max(loads) <= 1.02 * sum(loads) / 16 or max(loads) == max(r["size"] for r in rows)


def test_sharding_is_longest_first(spark, sf_dir):
    """All groups of these tables are large enough for a step of the heap each: loads equal those of a plain heap."""
    rows = entries.op4_sharding(spark, sf_dir).collect()
    texts = Counter(r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("text").collect())
    loads = [0] * 16
    for size in sorted((((len(t.encode()) if t else 0) + 1) * n for t, n in texts.items()), reverse=True):
        loads[loads.index(min(loads))] += size
    assert sorted(loads) == sorted(sum(r["size"] for r in rows if r["shard"] == s) for s in range(16))


@pytest.mark.parametrize("heap, cell", [(65_536, 1 << 18), (8, 1 << 18), (8, 500)])
def test_sharding_balances_many_equal_and_one_hot_group(spark, monkeypatch, heap, cell):
    for name, value in (("HEAP", heap), ("CELL_GROUPS", cell), ("CELL_ROWS", cell)):
        monkeypatch.setattr(sharding, name, value)
    df = spark.range(20_000).select(F.when(F.col("id") < 2000, F.lit(1)).otherwise(F.col("id")).alias("doc_id"), F.when(F.col("id") < 2000, "hot text of all").otherwise(F.concat(F.lit("t"), F.col("id").cast("string"))).alias("text"))
    rows = sharding.assign(df, 4).select("shard", "slot", "size").collect()
    by = defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r)
    loads = [sum(r["size"] for r in v) for v in by.values()]
    assert len(rows) == 20_000 and max(loads) - min(loads) <= 60
    assert all(sorted(r["slot"] for r in v) == list(range(len(v))) for v in by.values())


@pytest.mark.parametrize("part_bytes", [300, 20_000, 1 << 24])
def test_fingerprints_equal_brute_force(spark, odd, part_bytes):
    df = spark.read.parquet(f"{odd}/documents.parquet")
    got = sorted((tuple(-1 if v is None else v for v in r) for r in fingerprints.edited_likeness(df, part_bytes).collect()), key=str)
    rows = df.withColumn("place", F.monotonically_increasing_id()).orderBy("place").select("doc_id", "text").collect()
    docs = sorted(((r["doc_id"], r["text"] or "") for r in rows), key=lambda x: (x[0] is not None, x[0] or 0))
    want = []
    for (i, t), (_, n) in zip(docs, docs[1:] + docs[:1], strict=True):
        half = len(t) // 2
        e = (t[: len(t) - half] + n[:half]).encode()
        a, b, c = fingerprints.fingerprint(t.encode()), fingerprints.fingerprint(e), fingerprints.fingerprint(n.encode())
        want.append((-1 if i is None else i, len(t), hashlib.sha256(e).hexdigest(), fingerprints.to_text(a), fingerprints.to_text(b), fingerprints.likeness(a, b), fingerprints.likeness(a, c)))
    assert got == sorted(want, key=str)


def test_rows_with_one_id_are_dealt_to_many_parts(spark):
    docs = spark.createDataFrame([(5 if i % 3 else i, f"text {i} " * 20) for i in range(900)], "doc_id long, text string")
    rows = docs.select(F.col("doc_id").alias("id"), F.monotonically_increasing_id().alias("place"), F.octet_length("text").alias("size"))
    cuts = fingerprints.limits(rows, 4000)
    assert sum(i == 5 for i, _ in cuts) > 10 and cuts == sorted(set(cuts))
    parts = {(r["id"], r["place"]): r["part"] for r in rows.withColumn("part", fingerprints._range_of(cuts)).collect()}
    assert parts == {k: sum(c <= k for c in cuts) for k in parts} and len(set(parts.values())) > 30
    assert fingerprints.edited_likeness(docs, 4000).count() == 900


def brute_page(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
        path = rest[cut:].split("?")[0].split("#")[0]
    fits = [(len(h) + len(p), h + p, v) for v, h, p in urls.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, *(max(fits)[1:] if fits else (None, None))


def test_url_rules(spark, odd, sf_dir):
    for d in (odd, sf_dir):
        pages = {(r["page_id"], *brute_page(r["url"])[:3]): brute_page(r["url"])[3] for r in spark.read.parquet(f"{d}/pages.parquet").collect()}
        rows = entries.op6_url_filters(spark, d).collect()
        assert {(r["page_id"], r["host"], r["path"], r["rule"]) for r in rows} == set(pages) and len(rows) == spark.read.parquet(f"{d}/pages.parquet").count()
        assert all(r["verdict"] == (pages[r["page_id"], r["host"], r["path"], r["rule"]] or r["verdict"]) and r["verdict"] in ("allow", "block") for r in rows)


def brute_reputations(seen):
    """Posterior means and lower bounds in plain Python."""
    two = set(urls.SUFFIXES)
    suffix = lambda h: ".".join(h.split(".")[-2:]) if ".".join(h.split(".")[-2:]) in two else h.split(".")[-1]
    domain = lambda h: ".".join(h.split(".")[-(3 if ".".join(h.split(".")[-2:]) in two else 2) :])
    hosts = defaultdict(lambda: [0, 0])
    for h, b in seen:
        hosts[h][0] += b is not None
        hosts[h][1] += b or 0

    def up(children, key):
        out = defaultdict(lambda: [0, 0])
        for k, (n, b) in children.items():
            out[key(k)][0] += n
            out[key(k)][1] += b
        return out

    domains = up(hosts, domain)
    suffixes = up(domains, suffix)
    n, b = (sum(x[i] for x in suffixes.values()) for i in (0, 1))
    mean = dict.fromkeys(suffixes, (b + 0.5) / (n + 1))
    for level, parent in ((suffixes, lambda k: k), (domains, suffix), (hosts, domain)):
        rows = [(n, b, mean[parent(k)]) for k, (n, b) in level.items()]
        noise, spread = sum(m * (1 - m) for n, _, m in rows if n), sum(n * (b / n - m) ** 2 for n, b, m in rows if n)
        pages = sum(n for n, _, _ in rows) - sum(n > 0 for n, _, _ in rows)
        between = (spread - noise) / pages if pages else 0
        scale = sum(n * m * (1 - m) for n, _, m in rows) / max(sum(n for n, _, _ in rows), 1)
        weight = min(max(scale / between - 1 if between > 0 else 1000.0, 1.0), 1000.0)
        mean = {k: (b + weight * mean[parent(k)]) / (n + weight) for k, (n, b) in level.items()}
    return {h: (mean[h], max(mean[h] - 1.645 * math.sqrt(mean[h] * (1 - mean[h]) / (hosts[h][0] + weight + 1)), 0)) for h in hosts}


def test_reputations_and_verdicts_equal_brute_force(spark):
    rng = np.random.default_rng(8)
    names = [f"{a}.{b}.{c}" for a in ("www", "m", "x") for b in ("one", "two", "six") for c in ("com", "co.uk", "org.au")] + ["bad.host.com", "com", "co.uk", ""]
    seen = [(h, None if rng.random() < 0.2 else int(rng.random() < (0.95 if h.startswith("bad") else 0.2))) for h in names for _ in range(int(rng.integers(5, 60)))]
    table_ = urls.reputations(spark.createDataFrame(seen, "host string, bad int"))
    want = brute_reputations(seen)
    got = {r["host"]: (r["post_mean"], r["lower"]) for r in table_.collect()}
    assert got.keys() == want.keys() and all(got[h] == pytest.approx(want[h], abs=1e-9) for h in got)
    pages = spark.createDataFrame([(i, f"http://{h}/a/{i}", "x") for i, h in enumerate([*names, "new.one.com"])], "page_id long, url string, lower string")
    verdicts = {r["host"]: r["verdict"] for r in urls.judge(pages, table_, rules=[]).collect()}
    assert verdicts == {h: "block" if want.get(h, (0, 0))[1] > 0.5 else "allow" for h in [*names, "new.one.com"]} and verdicts["bad.host.com"] == "block"


def test_domains_below_suffixes_of_two_labels(spark):
    rows = spark.createDataFrame([(h,) for h in ("a.x.co.uk", "b.y.co.uk", "co.uk", "x.example.com", "com", "")], "h string")
    got = [tuple(r) for r in rows.select(urls.registered_domain(F.col("h")), urls.suffix(F.col("h"))).collect()]
    assert got == [("x.co.uk", "co.uk"), ("y.co.uk", "co.uk"), ("co.uk", "co.uk"), ("example.com", "com"), ("com", "com"), ("", "")]


def test_reputation_shrinks(spark):
    seen = [("bad.a.com", 1)] * 40 + [("good.a.com", 0)] * 40 + [("one.a.com", 1)] + [("new.a.com", None)] + [(f"h{i}.b.org", i % 9 == 0) for i in range(90)]
    rows = {r["host"]: r for r in urls.reputations(spark.createDataFrame([(h, None if b is None else int(b)) for h, b in seen], "host string, bad int")).collect()}
    assert rows["bad.a.com"]["lower"] > 0.5 > rows["one.a.com"]["lower"] and rows["good.a.com"]["post_mean"] < 0.2
    assert rows["good.a.com"]["post_mean"] < rows["new.a.com"]["post_mean"] < rows["one.a.com"]["post_mean"] < rows["bad.a.com"]["post_mean"]


def test_licence_findings_equal_sql(spark, odd, sf_dir):
    for d in (odd, sf_dir):
        con = duckdb.connect()
        con.sql(f"create view documents as select * from '{d}/documents.parquet{'/*.parquet' if d == odd else ''}'")
        got = sorted(map(tuple, licences.scan(spark.read.parquet(f"{d}/documents.parquet")).collect()), key=str)
        assert got == sorted(con.sql(licences.scan_sql()).fetchall(), key=str) and got


def test_licences_are_found_at_their_own_size(spark):
    """Whole texts in their usual layout, notices within lines, and a template that two others resemble."""
    texts = {"MIT": f"MIT License\n\nCopyright (c) 2020 A B\n\n{licence_texts.MIT}\n\n{licence_texts.AS_IS}\n\nand then the code", "Apache-2.0": "intro\n\n" + licence_texts.APACHE.replace(". ", ".\n\n"), "ISC": licence_texts.ISC + "\n\n" + licence_texts.ISC_AS_IS}
    texts["BSD-3-Clause"] = "Copyright A. All rights preserved.\n" + f"{licence_texts.BSD_TERMS} {licence_texts.BSD_NAMES}".replace(" 1. ", "\n\n1. ").replace(" 2. ", "\n\n2. ").replace(" 3. ", "\n\n3. ") + "\n\n" + licence_texts.BSD_AS_IS
    texts["BSD-2-Clause"] = licence_texts.BSD_TERMS.replace(" 1. ", "\n\n1. ").replace(" 2. ", "\n\n2. ") + "\n\n" + licence_texts.BSD_AS_IS
    rows = [(k, v) for k, v in texts.items()] + [("MIT", "The data were collected by many. Licensed under the MIT License. See the notes for more of it, all in one line."), ("LGPL-3.0", "We say: this is distributed under the terms of the GNU Lesser General Public License, version 3, as others do.")]
    got = licences.scan(spark.createDataFrame([(i, t) for i, (_, t) in enumerate(rows)], "doc_id long, text string")).collect()
    best = {i: max(((r["dice"], r["licence"]) for r in got if r["doc_id"] == i), default=None) for i in range(len(rows))}
    assert {i: b and b[1] for i, b in best.items()} == {i: k for i, (k, _) in enumerate(rows)} and all(b[0] > 0.97 for b in best.values())
    tie = [("b/1", "B", "one two three four"), ("a/1", "A", "one two three four")]
    assert [r["template"] for r in licences.scan(spark.createDataFrame([(1, "One, two; three four")], "doc_id long, text string"), listing=tie).collect()] == ["a/1"]


def test_decontamination(spark, odd):
    got = {(r["doc_id"], r["item_id"]) for r in entries.op1_decontamination(spark, odd).collect()}
    assert got == {(1, 0), (2, 0), (3, 0), (9, 3)}
    docs = spark.read.parquet(f"{odd}/documents.parquet")
    kept = decontaminate.keep(docs, spark.read.parquet(f"{odd}/benchmark.parquet"))
    assert kept.schema == docs.schema and kept.count() == len(ROWS) - 4
    assert len(list(decontaminate.blocks(spark.read.parquet(f"{odd}/benchmark.parquet"), 150))) > 1


def brute_classes(rows):
    """The class of each row as a list of row numbers; words, shingles, df and similarity in plain Python."""
    word = re.compile("[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+")
    parts = []
    for _, text in rows:
        w = word.findall("".join(c.lower() if c.isascii() else c for c in text or ""))
        parts.append(Counter(tuple(w[i : i + 5]) for i in range(max(len(w) - 4, min(len(w), 1)))))
    df = Counter(x for p in parts for x in p)
    idf = {x: round(8 * min(2, 1 + math.log(len(rows) / n) / math.log(64))) / 8 for x, n in df.items()}
    weighted = [{x: n * idf[x] for x, n in p.items()} for p in parts]
    total = [sum(p.values()) for p in weighted]
    holders = defaultdict(list)
    for i, x in enumerate(parts):
        for s in x or ["none"]:
            holders[s].append(i)
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in {(a, b) for h in holders.values() for a in h for b in h if a < b}:
        common = sum(min(x, weighted[b].get(s, 0.0)) for s, x in weighted[a].items())
        if not total[a] + total[b] or common >= neardup.LEAST * (total[a] + total[b] - common):
            up[max(root(a), root(b))] = min(root(a), root(b))
    return [root(i) for i in range(len(rows))]


def partition(ids):
    by = defaultdict(list)
    for i, x in enumerate(ids):
        by[x].append(i)
    return set(map(tuple, by.values()))


@pytest.mark.parametrize("cell", [(1024, 8 << 20), (2, 3000)])
def test_near_duplicates_equal_brute_force(spark, odd, sf_dir, monkeypatch, cell):
    """Whole tables, also with null and repeated doc_ids, and with buckets dealt into tiny chunks."""
    monkeypatch.setattr(neardup, "CELL_ROWS", cell[0])
    monkeypatch.setattr(neardup, "CELL_BYTES", cell[1])
    for d in (odd, sf_dir):
        docs = spark.read.parquet(f"{d}/documents.parquet")
        rows = [(r["doc_id"], r["text"]) for r in docs.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "text").orderBy("rid").collect()]
        got = neardup.classes(docs).orderBy("rid").collect()
        want = brute_classes(rows)
        assert [r["doc_id"] for r in got] == [i for i, _ in rows]
        assert partition(r["class_id"] for r in got) == partition(want)
        assert sum(r["keeper"] for r in got) == len(set(want))
        assert Counter(r["doc_id"] for r in entries.op10_neardup(spark, d).collect()) == Counter(i for i, _ in rows)


def test_one_row_of_each_class_is_kept_whole(spark, odd):
    docs = spark.read.parquet(f"{odd}/documents.parquet").withColumn("place", F.lit("mine")).withColumn("__place", F.lit("too"))
    kept = neardup.keep_one(docs)
    assert kept.schema == docs.schema and {(r["place"], r["__place"]) for r in kept.collect()} == {("mine", "too")}
    assert kept.count() == len(set(brute_classes(ROWS)))


def test_unlike_rows_with_one_id_are_two_classes(spark):
    rows = [(7, "first words " + BASE), (7, "quite another text of some length for this test"), (None, "alone here with no id at all"), (None, "other words and none in common")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3, "text")
    assert len({r["class_id"] for r in neardup.classes(docs).collect()}) == 4
    assert neardup.keep_one(docs).count() == 4


def test_common_shingles_are_counted_exactly(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    total, common, df = neardup.frequencies(docs)
    count = Counter()
    for r in docs.select("text").collect():
        _, data, offsets = next(textkernel.slices(pa.array([r["text"]], pa.string()), 1 << 30))
        count.update(set(textkernel.shingles(*textkernel.words(data, offsets))[0].tolist()))
    assert total == docs.count() and dict(zip(common.tolist(), df.tolist(), strict=True)) == {k: n for k, n in count.items() if n * neardup.COMMON >= total}


def test_components(spark):
    edges = [(i + 1, i) for i in range(40)] + [(100, 90), (101, 100), (101, 95)]
    got = {r["node"]: r["root"] for r in neardup.components(spark.createDataFrame(edges, "rid long, hub long")).collect()}
    assert got == {i: 0 for i in range(41)} | {90: 90, 95: 90, 100: 90, 101: 90}
    assert neardup.components(spark.createDataFrame([], "rid long, hub long")).count() == 0


def test_large_bucket_in_chunks(spark, monkeypatch):
    monkeypatch.setattr(neardup, "CHUNK", 8)
    reps = spark.createDataFrame([(i, 1, [5], bytes(56)) for i in range(60)], "rid long, size long, bands array<long>, bits binary")
    pairs = [tuple(r) for r in neardup.first_pairs(reps, *neardup.shared_bands(reps)).collect()]
    up = list(range(60))
    for a, b in pairs:
        x, y = sorted((up[a], up[b]))
        up = [x if u == y else u for u in up]
    assert set(up) == {0} and len(pairs) < 120


def test_cells_let_all_classes_meet(spark, monkeypatch):
    """Every two rows of different classes share a cell; rows of the largest class need not."""
    monkeypatch.setattr(neardup, "CELL_ROWS", 4)
    rows = [(i, 10, 0 if i < 40 else i) for i in range(60)]
    open_ = spark.createDataFrame([(r, s, 9) for r, s, _ in rows] + [(100, 5, 8), (101, 5, 8), (102, 5, 8)], "rid long, size long, band long")
    root = spark.createDataFrame([(r, c) for r, _, c in rows if c == 0] + [(100, 100), (101, 100), (102, 100)], "node long, root long")
    cells = defaultdict(set)
    for r in neardup.rest_cells(open_, root).collect():
        assert r["band"] == 9 and r["one"] <= r["other"] and r["side"] in (r["one"], r["other"])
        cells[r["one"], r["other"]].add((r["rid"], r["side"]))
    met = {(a, b) for (one, other), x in cells.items() for a, s in x for b, t in x if a < b and {s, t} == {one, other}}
    wanted = {(a, b) for a in range(60) for b in range(a + 1, 60) if b >= 40}
    assert wanted <= met and not any(b < 40 for _, b in met)


@pytest.mark.parametrize("head", [0.01, lm.HEAD])
def test_word_scores_equal_brute_force(spark, odd, sf_dir, head):
    for d in (odd, sf_dir):
        docs = spark.read.parquet(f"{d}/documents.parquet")
        rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
        held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2
        c = Counter()
        for i, t in rows:
            if not held(i):
                c.update([*lm.tokens(t), b""])
        n, v = sum(c.values()), len(c)
        want = Counter()
        for i, t in rows:
            w = [*lm.tokens(t), b""]
            want[i, held(i), len(w), sum(x in c for x in w), n, round(sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w), 4)] += 1
        got = lm.score(docs, head=head).collect()
        assert Counter((r["doc_id"], bool(r["held_out"]), r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 4)) for r in got) == want
        assert all(r["score"] < 0 for r in got)


def test_scores_equal_a_slow_recursion(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").where("doc_id < 60").withColumn("text", F.when(F.col("doc_id") % 9 != 4, F.substring("text", 1, 3000)))
    slow, want = lm.Adaptive(), {}
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    for i, t in rows:
        if zlib.crc32(str(i).encode()) % 7 != 2:
            slow.score(t)
    for i, t in rows:
        want[i] = slow.score(t, learn=False)
    got = {r["doc_id"]: r["score"] for r in lm.score(docs).collect()}
    assert got.keys() == want.keys() and all(got[i] == pytest.approx(want[i], rel=1e-6) for i in got)


def test_scores_do_not_depend_on_what_is_broadcast(spark, sf_dir):
    """A context seen once counts, whatever share of the training bytes it is."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    some, none = ({r["doc_id"]: r["score"] for r in lm.score(docs, share=share).collect()} for share in (2.0**-30, 2.0**-9))
    assert some.keys() == none.keys() and all(some[i] == pytest.approx(none[i], rel=1e-5) for i in some)


def test_learned_scores_on_held_out_rows(spark):
    d = "/root/testdata/sf0.01"
    labels = {r["doc_id"]: r for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    q = [(labels[r["doc_id"]]["quality"], r["predicted"]) for r in entries.op2_quality(spark, d).collect() if r["held_out"] and r["doc_id"] in labels]
    assert np.mean([a == b for a, b in q]) > 0.93
    x = [(labels[r["doc_id"]]["toxic"], r["predicted"]) for r in entries.op7_toxicity(spark, d).collect() if r["held_out"] and r["doc_id"] in labels]
    assert np.mean([a == b for a, b in x]) > 0.9


def test_training_is_bounded_in_rows(spark):
    docs = spark.createDataFrame([(1, f"text {i}") for i in range(500)] + [(2, "other")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, quality int")
    assert common.training_texts(docs, labels, "quality", 4, 9, 10).count() == 2


def test_tables_with_extra_columns_and_clashing_names(spark, odd, tmp_path):
    """labels, benchmark and pages with columns that operators use for themselves."""
    from pyspark.sql.functions import lit

    for name in ("documents", "labels", "benchmark", "pages"):
        df = spark.read.parquet(f"{odd}/{name}.parquet")
        for c in ("label", "host", "path", "bad", "n", "fold", "place", "lower", "verdict", "salt", "item", "gram"):
            df = df if c in df.columns else df.withColumn(c, lit("clash"))
        df.write.parquet(f"{tmp_path}/{name}.parquet")
    for name, run in entries.queries().items():
        key = lambda rows: sorted(map(str, rows))
        assert key(run(spark, str(tmp_path)).collect()) == key(run(spark, odd).collect()), name


def test_pipeline_on_awkward_rows(spark, odd):
    docs = spark.read.parquet(f"{odd}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, docs, odd)
        assert kept.schema == docs.schema and kept.count() <= docs.count()
    assert corpus_pipeline.run(spark, odd).count() >= 1


def brute_grams(text):
    """The n-grams of a text's tokens and of their shapes, as tuples."""
    text = text or ""
    tokens = [t.encode() for t in re.findall("(?:[0-9A-Za-z]|[^\x00-\x7f])+|[^0-9A-Za-z\x09-\x0d\x20\x80-\U0010ffff]+", text)]
    low = [t.lower() for t in tokens]

    def shape(t):
        up, lo, digit = (sum(a <= c <= b for c in t) for a, b in ((65, 90), (97, 122), (48, 57)))
        word = t[0] >= 128 or chr(t[0]).isalnum()
        return ("sign", t) if not word else "digit" if digit else "caps" if up >= 2 and not lo else "title" if up == 1 else "mixed" if up else "plain"

    shapes = ["again" if i and low[i] == low[i - 1] else shape(t) for i, t in enumerate(tokens)]
    at = lambda x, i: x[i] if i >= 0 else None
    return [g for i in range(len(tokens)) for g in (("1", low[i]), ("2", at(low, i - 1), low[i]), ("s2", at(shapes, i - 1), shapes[i]), ("s3", at(shapes, i - 2), at(shapes, i - 1), shapes[i]))]


def test_quality_scores_equal_brute_force(spark, odd, sf_dir):
    """Each n-gram has one number, whatever the text, and a score is the logistic of its numbers' weights."""
    for d in (odd, sf_dir):
        docs, labels = (spark.read.parquet(f"{d}/{x}.parquet") for x in ("documents", "labels"))
        model = quality.train(docs, labels)
        number, got, want = {}, Counter(), Counter()
        rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
        for i, t in rows:
            grams = brute_grams(t)
            _, data, offsets = next(textkernel.slices(pa.array([t], pa.string()), 1 << 30))
            found = quality.features(data, offsets)[0].tolist()
            assert len(found) == len(grams) and all(number.setdefault(g, f) == f for g, f in zip(grams, found, strict=True))
            x = model.bias + sum(float(model.weights[number[g]]) for g in grams) * quality.SCALE / max(len(grams), 1)
            want[i, round(1 / (1 + math.exp(-x)), 4)] += 1
        assert len(set(number.values())) > 0.9 * len(number) * (len(number) < 20_000)
        for r in quality.score(docs, model).collect():
            got[r["doc_id"], round(r["score"], 4)] += 1
        assert sum((got - want).values()) <= 0.01 * len(rows)  # the last digit may round either way


def brute_toxicity(model, text):
    """Score by regular expressions and lists alone."""
    low = "".join(c.lower() if c.isascii() else c for c in text or "")
    said = {tuple(k.split()): ("I", v) for k, v in model.insults.items() if not k.endswith("*")}
    stems = {k[:-1]: v for k, v in model.insults.items() if k.endswith("*")}
    fixed = {(w,): (c, 3.0 * (c == "T")) for c, words in (("R", toxicity.REPORTS), ("N", toxicity.NEGATIONS), ("P", toxicity.TARGETS), ("T", toxicity.THREATS)) for w in words}
    patterns = fixed | {tuple(k.split()): ("T", v) for k, v in toxicity.PHRASES.items()} | said
    total = 0.0
    for clause in re.split("[.!?;\n]", low):
        words, apart, end = [], [], 0
        for m in re.finditer("(?:[0-9a-z]|[^\x00-\x7f])+", clause):
            apart.append(clause[end : m.start()] != " ")
            words.append(m.group())
            end = m.end()
        kinds = []
        for i in range(len(words)):
            ends = [patterns[tuple(words[j : i + 1])] for j in range(max(0, i - 3), i + 1) if tuple(words[j : i + 1]) in patterns and not any(apart[j + 1 : i + 1])]
            best = max(ends, key=lambda x: (x[1], x[0] != "O"), default=("O", 0.0))
            stem = max((v for k, v in stems.items() if words[i].encode().startswith(k.encode())), default=0.0)
            kinds.append(("I", stem) if stem > best[1] else best)
        if not any(w for _, w in kinds):
            continue
        for i, (k, w) in enumerate(kinds):
            before = [x for x, _ in kinds[:i]]
            if k in "IT" and w:
                f = (0.7 if "R" in before else 1) * (0.7 if "N" in before[-3:] else 1)
                near = "P" in before[-4:]
                total += w * f * ((1.0 if near else 0.3) if k == "T" else 1.2 if near else 1.0)
    x = max(min(model.slope * total + model.shift, 35), -35)
    return 1 / (1 + math.exp(-x))


def test_toxicity_scores_equal_brute_force(spark, odd, sf_dir):
    for d in (odd, sf_dir):
        docs = spark.read.parquet(f"{d}/documents.parquet")
        model = toxicity.train(docs, spark.read.parquet(f"{d}/labels.parquet"))
        model.insults |= {"moron": 6.0, "idiot moron": 9.0}
        want = Counter((r["doc_id"], round(brute_toxicity(model, r["text"]), 6)) for r in docs.select("doc_id", "text").collect())
        got = Counter((r["doc_id"], round(r["score"], 6)) for r in toxicity.score(docs, model).collect())
        assert got == want and len({s for _, s in got}) > 1


def test_scores_ignore_other_columns(spark, odd):
    docs = spark.read.parquet(f"{odd}/documents.parquet")
    labels = spark.read.parquet(f"{odd}/labels.parquet")
    for module in (quality, toxicity):
        model = module.train(docs, labels)
        a = module.score(docs, model).collect()
        b = module.score(docs.withColumn("lang", F.lit("zz")).withColumn("source", F.lit("q")), model).collect()
        assert [r["score"] for r in a] == [r["score"] for r in b] and all(0 <= r["score"] <= 1 for r in a)
        assert module.keep(docs, model).schema == docs.schema


def test_pipeline_stages(spark, sf_dir):
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality classifier", "toxicity", "MinHash near-dedup", "benchmark decontamination", "packing"]
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    got = {r["doc_id"] for r in corpus_pipeline.run(spark, sf_dir).select("doc_id").distinct().collect()}
    left = {r["doc_id"]: r["text"] for r in docs.collect()}
    good = {r["doc_id"] for r in entries.op2_quality(spark, sf_dir).where("predicted = 1").collect()}
    bad = {r["doc_id"] for r in entries.op7_toxicity(spark, sf_dir).where("predicted = 1").collect()}
    left = {i: t for i, t in left.items() if i in good - bad}
    by, rows = defaultdict(list), sorted(left.items())
    for (i, _), c in zip(rows, brute_classes(rows), strict=True):
        by[c].append(i)
    leaky = {r["doc_id"] for r in entries.op1_decontamination(spark, sf_dir).collect()}
    for members in by.values():  # one of each class, unless the one that stayed holds a benchmark item
        kept = got & set(members)
        assert len(kept) == 1 or not kept and leaky & set(members)
    assert not got & leaky and got <= set(left)
