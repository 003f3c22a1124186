"""Each corpus operator against a plain version, a round trip or held-out labels, on small awkward tables."""

import hashlib
import math
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from spark_influence.llm import bpe, catalog, common, licenses, line_dedup, mixing, ngram_join, quality_classifier, quality_rules, shard, topk, warc

from . import brute

SMALL = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long, score double, key string, extra int"


def texts():
    rnd = random.Random(3)
    words = ["alpha", "Beta", "gamma,", "delta.", "of", "the", "x#y", "ünï", "one|two", "!!"]
    base = [" ".join(rnd.choice(words) for _ in range(60)) for _ in range(8)]
    out = [None, "", " \n\t", "one", "one two", "The MIT", base[0], base[0], base[0] + " tail", base[1] + "\n" + base[2], base[2] + "\n" + base[1], "long " * 30000]
    out += [b.replace("of", "in", 1) for b in base] + [base[3] + "\nLicensed under the Apache License, Version 2.0.", "cc-by-nc CC BY NC under the mit license cc by nc"]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", f"src{i % 3}" if i % 4 else None, len(t or ""), 0.5, "k", 1) for i, t in enumerate(texts())]
    rows += [rows[6], (None, "one two three four", "en", "src1", 18, None, None, 2), (None, None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_components_on_a_path(spark):
    e = [(i, i + 1) for i in range(300)] + [(1000, 1001), (5, 5)]
    got = {r.node: r.comp for r in common.components(spark.createDataFrame(e, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(301)) and got[1001] == 1000


@pytest.mark.parametrize(("k", "percent"), [(3, 90), (5, 80), (2, 60)])
def test_join_equals_brute_force(docs, k, percent):
    got = ngram_join.similarity_components(docs, k, percent).collect()
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    want = brute.components(rows, k, percent)
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got if r.doc_id is not None) == sorted((d, *want[d, t]) for d, t in rows if d is not None)
    assert len(got) == len(rows)


def test_join_finds_every_link_of_random_sets():
    """Cells and tree together miss no pair, whatever the sizes."""
    rng = np.random.default_rng(5)
    for percent in (60, 80, 90):
        ends = ngram_join.size_classes(percent)
        for _ in range(300):
            n = int(rng.integers(2, 80))
            x = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
            drop, add = int(rng.integers(0, max(1, len(x) // 4) + 1)), int(rng.integers(0, max(1, len(x) // 4) + 1))
            y = np.unique(np.concatenate([x[drop:], rng.integers(0, 2**63, add).astype(np.uint64)]))
            both = ngram_join.overlap(x, y)
            if not len(y) or np.array_equal(x, y) or 100 * both < percent * (len(x) + len(y) - both):
                continue
            assert set(ngram_join.parts(x, percent, ends)) & set(ngram_join.parts(y, percent, ends))
            assert ngram_join.link([0], [1], [x, y], percent) == [(0, 1)]


def test_large_family_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK", 8)
    monkeypatch.setattr(ngram_join, "CELL", 4)
    rnd = random.Random(9)
    base = [f"w{i}" for i in range(80)]
    rows = []
    for i in range(60):
        w = list(base)
        for _ in range(rnd.randint(0, 4)):
            w[rnd.randrange(80)] = f"z{rnd.randrange(1000)}"
        rows.append((i, " ".join(w)))
    got = ngram_join.similarity_components(spark.createDataFrame(rows, "doc_id long, text string"), 3, 90).collect()
    want = brute.components(rows, 3, 90)
    assert {(r.doc_id, r.n_shingles, r.component_id) for r in got} == {(d, *v) for (d, _), v in want.items()}


def test_quality_on_held_out_labels(spark):
    d = "/root/testdata/sf0.01"
    got = catalog.queries()["op1_quality_classifier"](spark, d).join(common.table(spark, d, "labels"), "doc_id").where("held_out").select("score", "quality").collect()
    right = np.mean([(r.score >= 0.7) == (r.quality == 1) for r in got])
    assert right > 0.93 and all(0 <= r.score <= 1 for r in got)


def test_quality_edge_cases(spark, docs, empty):
    model = quality_classifier.fit(docs, spark.createDataFrame([], "doc_id long, quality int"))
    out = quality_classifier.score(docs, model)
    assert {r.score for r in out.collect()} == {0.5} and out.columns == [*[c for c in docs.columns if c != "score"], "score"]
    assert quality_classifier.score(empty, model).count() == 0


def test_bpe_equals_the_tokenizers_library(spark, docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.vocabulary_file())
    odd = ["<|endoftext|>a<|endoftext|> b", "don't  \n\n stop\x1c\x85 x", "中文 الع ١٢ ½ 🙂🙂", "a" * 5000, "́x \r\n"]
    df = docs.unionByName(spark.createDataFrame([(100 + i, x) for i, x in enumerate(odd)], "doc_id long, text string"), allowMissingColumns=True)
    for r in bpe.encode_decode(df.select("doc_id", "text", F.col("text").alias("raw")), bpe.vocabulary_file(), extra=("ids", "decoded")).collect():
        ids = t.encode(r.raw or "", add_special_tokens=False).ids
        assert r.ids == ids and r.n_tokens == len(ids) and r.decoded == t.decode(ids, skip_special_tokens=False)
        assert r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(r.decoded.encode()).hexdigest()


def test_shards_are_even_gapless_and_repeatable(spark, docs, empty):
    slim = docs.select("doc_id", F.length("text").alias("size"))
    a = sorted(map(tuple, shard.shuffle_into_shards(slim, 4, rows_per_block=3).collect()), key=str)
    assert a == sorted(map(tuple, shard.shuffle_into_shards(slim, 4, rows_per_block=3).collect()), key=str)
    by = {}
    for r in a:
        by.setdefault(r[2], []).append(r[3])
    assert max(map(len, by.values())) - min(map(len, by.values())) <= 1 and all(sorted(v) == list(range(len(v))) for v in by.values())
    assert shard.shuffle_into_shards(empty.select("doc_id"), 4).count() == 0


def test_communication_matrix_has_its_margins():
    counts, sizes = np.array([5, 0, 17, 3, 8]), np.array([10, 10, 13])
    m = np.stack([shard.matrix_row(1, counts, sizes, i) for i in range(5)])
    assert (m.sum(1) == counts).all() and (m.sum(0) == sizes).all() and (m >= 0).all()
    # the mean over seeds is that of the hypergeometric law
    mean = np.mean([shard.matrix_row(s, counts, sizes, 2)[0] for s in range(2000)])
    assert abs(mean - 17 * 10 / 33) < 0.15
    big = [shard._hyper(np.random.default_rng(s), 10**10, 3 * 10**10, 10**9) for s in range(50)]
    assert abs(np.mean(big) / (10**9 / 4) - 1) < 1e-4


def test_budget_fit():
    rng = np.random.default_rng(2)
    for _ in range(50):
        lengths = np.unique(rng.integers(1, 400, 20))
        counts = rng.integers(1, 30, len(lengths))
        budget = int(rng.integers(0, (lengths * counts).sum() + 1))
        take = mixing.fit_counts(lengths, counts, budget, dp_words=2048)
        assert (take >= 0).all() and (take <= counts).all()
        assert budget - lengths.max() < (lengths * take).sum() <= budget
    assert mixing.fit_counts(np.array([3, 5]), np.array([2, 1]), 8).tolist() == [1, 1]


def test_targets_reshare_what_is_above_the_cap():
    assert mixing.fill_targets([10, 100, 100], [5, 2, 1], 1.5, 2.0) == pytest.approx([20, 295 * 2 / 3, 295 / 3])
    assert mixing.fill_targets([0, 10], [5, 2], 1.5, 2.0) == pytest.approx([0, 15])


def test_mix_keeps_its_promises(docs, empty):
    rows = mixing.mix(docs).collect()
    assert len(rows) == docs.count()
    for r in rows:
        assert r.size == len(brute.WORD.findall(r.text or "")) and 0 <= r.taken <= 2 * r.size and r.taken == r.size * r.times
    by = {}
    for r in rows:
        by.setdefault(r.source, []).append(r)
    for v in by.values():
        assert sum(r.size for r in v) == v[0].source_size
        least = max((r.size for r in v), default=0)
        assert abs(sum(r.taken for r in v) - v[0].target) <= least
    key = lambda r: (str(r.doc_id), str(r.text), r.times)
    assert sorted(map(key, rows)) == sorted(map(key, mixing.mix(docs.repartition(3)).collect()))
    assert mixing.mix(empty).count() == 0


def test_line_dedup_equals_brute_force(docs, empty):
    last = line_dedup._LAST
    rows = sorted(((r.doc_id if r.doc_id is not None else last, r.text) for r in docs.collect()), key=lambda t: t[0])
    seen, want = {}, {}
    for d, t in rows:
        repeats = [u[:3] for u in brute.units(t) if seen.setdefault(u[3], (d, t, u[0])) != (d, t, u[0])]
        want[d, t] = brute.runs(repeats, 20)
    for r in line_dedup.dedup_units(docs.withColumn("spans", F.lit(1)).withColumn("was", F.col("text"))).collect():
        spans, n = want[r.doc_id if r.doc_id is not None else last, r.was]
        assert r.n_removed == n and [(x.start, x.end) for x in r.removed_spans] == spans
        if r.was is None:
            assert r.text is None
            continue
        kept, at = "", 0
        for s, e in spans:
            kept, at = kept + r.was[at:s], e
        assert r.text == kept + r.was[at:]
    assert sum(n for _, n in want.values()) > 0
    assert line_dedup.dedup_units(empty).count() == 0


def test_passage_pasted_into_lines_goes(spark):
    passage = "A first sentence of quite a few words stands here in the text. A second sentence of as many words follows it there. And a third one of rather more than eight words ends the passage."
    rows = [(0, f"Start of one. {passage} End of one."), (1, f"Another start. {passage} Another end."), (2, "A clean text with words of its own. Nothing is repeated in it at all.")]
    rows += [(3, "A line of eight words in many clean texts.\nThe rest is new here."), (4, "A line of eight words in many clean texts.\nThe rest differs there.")]
    out = {r.doc_id: r.text for r in line_dedup.dedup_units(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out[0] == rows[0][1] and "sentence" not in out[1].split("here in the text. ")[-1] and len(out[1]) < 130
    assert all(out[i] == rows[i][1] for i in (2, 3, 4))


def test_licenses(docs, empty):
    for r in licenses.license_scan(docs.withColumn("raw", F.col("text"))).collect():
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == brute.license_base(r.raw, licenses.PHRASES)
        assert set(filter(None, r.base_labels.split(","))) <= set(filter(None, r.labels.split(","))) and 0 <= r.score <= 1
    assert licenses.license_scan(empty).count() == 0


def test_labels_of_templates_equal_brute_force(docs):
    rnd = random.Random(8)
    texts = []
    for label, markup in licenses.TEMPLATES:
        for keep in (0, 1):
            texts.append("Some words first; " + brute.instance(markup, rnd, keep) + ". And some after")
        texts.append(brute.instance(markup, rnd, 1).replace(" the ", " der ", 1).replace("license", "licence", 1))
    for t in texts:
        words = licenses.words_of(t.encode())
        joined = b" " + b" ".join(words) + b" "
        for label, markup in licenses.TEMPLATES:
            got = bool(licenses.Template(label, markup).find(words, joined))
            assert got == brute.has_template(markup, [w.decode() for w in words]), (label, t)


def test_places_in_a_long_text():
    text = b"x under the mit license y " * 20_000
    n, base, _ = licenses.scan(text, [], {b"under the mit license": "mit"})
    assert n == 120_000 and [b[0] for b in base] == [6 * i + 1 for i in range(20_000)]


def test_template_regions():
    t = licenses.Template("x", "the <<who:1..2>> may [[freely|at will]] use this")
    find = lambda s: t.find(w := licenses.words_of(s.encode()), b" " + b" ".join(w) + b" ")
    assert find("The owner may use this") == [(0, 5)] and find("well, the new owner may at will use this!") == [(1, 9)]
    assert not find("the may use this") and not find("the owner may gladly use this") and not find("the very new owner may use this")


@pytest.mark.parametrize("chunk", [7, 64, 65536])
def test_warc_round_trip(spark, tmp_path, chunk):
    rows = [(1, "http://a/x y\n", "é" * 2000), (5, None, "é" * 2000), (3, "u", "é" * 2000), (2, "u", None), (4, "u", ""), (6, "u", "short"), (7, "u", "short"), (None, "u", "é" * 2000), (8, "u", "z" * 200_000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    index = common.spill(warc.write_archives(warc.record_rows(pages, chunk=chunk), tmp_path.as_uri()), "index")
    chunks = warc.read_archives(index.select("path").distinct(), chunk).collect()
    whole = {}
    for c in sorted(chunks, key=lambda c: c.chunk_no):
        data = whole.get(c.page_id, b"") + bytes(c.data)
        assert hashlib.sha1(data).hexdigest() == c.sha1_so_far and len(data) == c.bytes_so_far
        whole[c.page_id] = data
    last = {c.page_id: c for c in chunks if c.is_last}
    for i, _, html in rows:
        full = (html or "").encode()
        assert last[i].declared_bytes == len(full) and last[i].declared_sha1 == hashlib.sha1(full).hexdigest()
        revisit = html == "é" * 2000 and i != 5
        assert last[i].record_type == ("revisit" if revisit else "response") and last[i].refers_to == (5 if revisit else None)
        assert whole[i] == (b"" if revisit else full)


def test_rules_equal_brute_force(docs, empty):
    cols = quality_rules.COUNTS
    for r in quality_rules.text_counts(docs.withColumn("raw", F.col("text"))).collect():
        assert tuple(r[c] for c in cols) == brute.counts(r.raw)
    out = quality_rules.judge(common.spill(quality_rules.text_counts(docs), "c")).collect()
    assert all(not (r.kept and r.base_failed) for r in out)
    assert quality_rules.judge(common.spill(quality_rules.text_counts(empty), "c")).count() == 0


def test_rules_keep_good_and_drop_bad(spark):
    d = "/root/testdata/sf0.01"
    got = catalog.queries()["op9_quality_rules"](spark, d).join(common.table(spark, d, "labels"), "doc_id").where("not base_failed").select("kept", "quality").collect()
    assert np.mean([r.kept for r in got if r.quality == 1]) > 0.98 and np.mean([r.kept for r in got if r.quality == 0]) < 0.1


def test_rules_run_no_python(docs):
    plan = quality_rules.text_counts(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


@pytest.mark.parametrize("shard_rows", [16, 10_000])
def test_top_k_equals_brute_force(spark, shard_rows):
    rng = np.random.default_rng(4)
    v = {i: rng.integers(-64, 64, 8).tolist() for i in range(150)} | {i: [1.0] * 8 for i in range(150, 260)}
    rows = [(i, [float(x) / 64 for x in e]) for i, e in v.items()] + [(400, None), (420, [None] * 8), (440, [math.nan] * 8), (None, [1.0] * 8), (460, [math.inf] * 8)]
    vectors = common.spill(topk.quantised(spark.createDataFrame(rows, "vec_id long, embedding array<float>")), "v")
    queries = vectors.where("vec_id % 20 = 0").select(F.col("vec_id").alias("query_id"), "v")
    got = sorted((r.query_id, r.rank, r.vec_id, r.score) for r in topk.top_k(vectors, queries, 5, shard_rows).collect())
    e = {r.vec_id: np.array(r.v) for r in vectors.collect()}
    want = []
    for q in e:
        if q % 20 == 0:
            best = sorted((-int(e[q] @ e[c]), c) for c in e if c != q)[:5]
            want += [(q, i + 1, c, -s) for i, (s, c) in enumerate(best)]
    assert got == sorted(want)


def test_top_k_of_huge_components(spark):
    rows = [(0, [1e30, 1.0]), (1, [1e30, 2.0]), (2, [-1e30, 1.0]), (3, [1.0, 1.0])]
    vectors = common.spill(topk.quantised(spark.createDataFrame(rows, "vec_id long, embedding array<double>")), "v")
    queries = vectors.where("vec_id = 0").select(F.col("vec_id").alias("query_id"), "v")
    got = [(r.vec_id, r.score) for r in topk.top_k(vectors, queries, 5).orderBy("rank").collect()]
    assert got == [(1, 2**63 - 1), (3, 2**63 - 1), (2, -(2**63 - 1))]


def test_shards_survive_other_cuts_of_the_files(spark, docs):
    """The same rows get the same places whatever the scans' partitions are."""
    slim = docs.select("doc_id", F.length("text").alias("size"), F.lit(1).alias("rank")).repartition(3, "doc_id")
    found = []
    for most in ("128m", "300"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", most)
        found.append(sorted(map(tuple, shard.shuffle_into_shards(slim, 4, rows_per_block=3).collect()), key=str))
    spark.conf.unset("spark.sql.files.maxPartitionBytes")
    assert found[0] == found[1]


def test_archives_are_read_by_several_tasks(spark, tmp_path):
    pages = spark.createDataFrame([(i, "u", f"text {i}") for i in range(64)], "page_id long, url string, html string").repartition(16)
    index = common.spill(warc.write_archives(warc.record_rows(pages).repartition(8, "page_id").sortWithinPartitions("page_id", "chunk_no"), tmp_path.as_uri()), "index")
    read = warc.read_archives(index.select("path").distinct(), tasks=8)
    assert read.groupBy(F.spark_partition_id()).count().count() > 1 and read.count() == 64


def test_windows_of_a_long_text(spark):
    t = " ".join(f"w{i}" for i in range(30_000)) + " w5 w6 w7 end"
    got = quality_rules.text_counts(spark.createDataFrame([(1, t)], "doc_id long, text string")).first()
    assert tuple(got[c] for c in quality_rules.COUNTS) == brute.counts(t) and got.n_repeat_words == 6


@pytest.mark.parametrize("n", [40, 300])
def test_forest_connects_what_the_points_allow(n):
    rng = np.random.default_rng(n)
    base = rng.integers(0, 9, (6, 32))
    points = np.clip(base[rng.integers(0, 6, n)] + rng.integers(-1, 2, (n, 32)), 0, None)
    sizes = points.sum(1)
    tree = ngram_join.RTree(points, sizes)
    comp, pairs = ngram_join.forest(points, sizes, 80)
    some = ngram_join.forest(points, sizes, 80, comp)
    assert not some[1] and len(set(some[0].tolist())) == len(set(comp.tolist()))
    i, j, _ = tree.candidates(points, sizes, 80)
    root = list(range(n))
    for x, y in zip(i.tolist(), j.tolist()):
        while root[x] != x:
            x = root[x]
        while root[y] != y:
            y = root[y]
        root[max(x, y)] = min(x, y)
    want = [x for x in range(n)]
    for x in range(n):
        y = x
        while root[y] != y:
            y = root[y]
        want[x] = y
    assert len(pairs) == n - len(set(want)) and len({*zip(comp.tolist(), want)}) == len(set(want)) == len(set(comp.tolist()))


def test_queries_on_empty_tables(spark, tmp_path):
    for name, schema in (("documents", "doc_id long, text string, lang string, source string, n_chars long"), ("labels", "doc_id long, quality int, toxic int"), ("pages", "page_id long, url string, html string"), ("embeddings", "vec_id long, embedding array<float>, label int")):
        spark.createDataFrame([], schema).write.parquet(str(tmp_path / f"{name}.parquet"))
    for name, f in catalog.queries().items():
        assert f(spark, str(tmp_path)).count() == 0, name


def test_crc_and_sizes_of_shards(spark):
    out = catalog.queries()["op3_shard"](spark, SMALL).collect()
    text = {r.doc_id: r.text for r in common.table(spark, SMALL, "documents").collect()}
    assert all(r.size == len(text[r.doc_id].encode()) + 16 and r.text_crc32 == zlib.crc32(text[r.doc_id].encode()) for r in out)
