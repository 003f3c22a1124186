"""The corpus operators where they once did less than the whole job."""

import itertools
import os
import math
import random

import numpy as np
import pyarrow as pa

import corpus_pipeline

from spark_influence.llm import common, ngram_join, quality_rules


def test_rates_are_estimated_rule_by_rule():
    """Exact counts of a known mixture: the rates come out, and a rule that misfires on 5 % of good texts doesn't decide alone."""
    prior, right_good, right_bad = 0.9, (0.95, 0.99, 0.99), (0.6, 0.7, 0.8)
    patterns = []
    for v in itertools.product((-1, 1), repeat=3):
        good = math.prod(g if x > 0 else 1 - g for g, x in zip(right_good, v))
        bad = math.prod(1 - b if x > 0 else b for b, x in zip(right_bad, v))
        patterns.append((v, round(1_000_000 * (prior * good + (1 - prior) * bad))))
    z, weights = quality_rules.em(patterns)
    assert abs(z - math.log(prior / (1 - prior))) < 0.05
    for w, g, b in zip(weights, right_good, right_bad):
        assert abs(w[-1] - math.log((1 - g) / b)) < 0.1 and abs(w[1] - math.log(g / (1 - b))) < 0.1
    assert z + weights[0][-1] + weights[1][1] + weights[2][1] > 0
    assert z + weights[0][-1] + weights[1][-1] + weights[2][1] < 0


def test_the_first_cell_of_a_partition_is_shared_too():
    """Two sets whose one common cell comes first; then any rows in any batches."""

    def run(rows, cuts):
        cuts = [0, *cuts, len(rows)]
        some = [rows[a:b] for a, b in itertools.pairwise(cuts)]
        batches = [pa.RecordBatch.from_arrays([pa.array([c for c, _ in x], pa.int64()), pa.array([h for _, h in x], pa.int64())], ["cell", "h"]) for x in some]
        return [(r["cell"], r["h"]) for b in ngram_join.shared_cells(iter(batches)) for r in b.to_pylist()]

    assert run([(5, 1), (5, 2), (7, 3)], []) == [(5, 1), (5, 2)]
    rnd = random.Random(4)
    for _ in range(300):
        rows = sorted((rnd.randrange(6), rnd.randrange(4)) for _ in range(rnd.randrange(1, 14)))
        once = set(rows)
        want = sorted(r for r in once if sum(c == r[0] for c, _ in once) > 1)
        assert run(rows, sorted(rnd.randrange(len(rows) + 1) for _ in range(rnd.randrange(4)))) == want


def test_one_of_near_copies_without_ids_stays(spark):
    words = [f"w{i}" for i in range(120)]
    rows = [(None, " ".join([*words[:i], "other", *words[i + 1 :]]), "en", "s", 1) for i in (10, 119)] + [(4, "quite another text of some words", "en", "s", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r.doc_id or 0 for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()) == [0, 4]


def test_points_of_any_counts_come_back():
    points = [np.arange(256) % 200, np.zeros(256, int), np.array([70_000, *[3] * 255])]
    assert np.array_equal(ngram_join.unpack([ngram_join.pack(p) for p in points]), np.stack(points))
    assert ngram_join.unpack([]).shape == (0, 256)


def test_scratch_tables_go(spark):
    with common.Scratch(spark) as held:
        a = held.spill(spark.range(10).repartition(3), "a")
        b = held.spill(a.where("id > 4"), "b")
        paths = [p.removeprefix("file:") for some in held.paths.values() for p in some]
        held.drop("a")
        assert b.count() == 5 and [os.path.exists(p) for p in paths] == [False, True]
    assert not any(map(os.path.exists, paths))


def test_long_texts_that_share_a_passage_are_no_family(spark):
    """Points of 256 groups let any two long sets pass: one family of all of them, whose pairs were then all made."""
    rng = np.random.default_rng(5)
    passage = [f"p{i}" for i in range(600)]
    words = [passage + [f"w{x}" for x in rng.integers(0, 50_000, 7_400 + 10 * i)] for i in range(12)]
    near = [w if i != 9 else words[2][:-300] for i, w in enumerate(words)]
    docs = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(near)], "doc_id long, text string")
    raw = docs.selectExpr("doc_id as key", "doc_id", "cast(text as binary) as raw")
    with common.Scratch(spark) as held:
        tied = ngram_join._ties(common.spill(ngram_join._sets(raw, 5), "sets"), raw, 5, 80, held).collect()
    sets = [ngram_join.shingles(" ".join(w).encode(), 5) for w in near]
    assert [{r.a, r.b} for r in tied] == [{ngram_join.set_hash(sets[2]), ngram_join.set_hash(sets[9])}]
    found = {r.doc_id: r.component_id for r in ngram_join.similarity_components(docs).collect()}
    assert found == {i: 2 if i == 9 else i for i in range(12)}


def test_points_fold_to_fewer_groups():
    rng = np.random.default_rng(6)
    sets = [np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64)) for n in (1, 2_048, 2_049, 9_000)]
    sizes = list(map(len, sets))
    assert [ngram_join.point_groups(n) for n in (1, 2_048, 2_049, 9_000)] == [256, 256, 512, 2_048]
    packed = [ngram_join.pack(ngram_join.count_vectors([s], ngram_join.point_groups(len(s)))[0]) for s in sets]
    assert np.array_equal(ngram_join.folded(packed, sizes), ngram_join.count_vectors(sets, 256))
    assert np.array_equal(ngram_join.folded(packed[2:], sizes[2:]), ngram_join.count_vectors(sets[2:], 512))


def test_large_families_in_rounds(spark, monkeypatch):
    """Comparing what is left of large families in many rounds gives the components that plain comparison gives."""
    rng = np.random.default_rng(7)
    base = [f"b{i}" for i in range(300)]
    texts = []
    for i in range(60):  # pairs of near copies, all of them a little too far from the others
        w = list(base)
        for at in rng.choice(300, 4, replace=False):
            w[at] = f"x{i // 2}-{at}"
        texts.append(w + [f"y{i}"])
    for i in range(0, 60, 2):
        texts[i + 1] = [*texts[i][:-1], f"z{i}"]
    docs = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
    monkeypatch.setattr(ngram_join, "BLOCK", 8)
    monkeypatch.setattr(ngram_join, "ROUND_BYTES", 1)
    calls = []
    search = ngram_join._search
    monkeypatch.setattr(ngram_join, "_search", lambda *a: calls.append(1) or search(*a))
    found = {r.doc_id: r.component_id for r in ngram_join.similarity_components(docs).collect()}
    sets = [set(ngram_join.shingles(" ".join(w).encode(), 5).tolist()) for w in texts]
    name = list(range(60))
    for a, b in itertools.combinations(range(60), 2):
        if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            name = [min(name[a], name[b]) if x in (name[a], name[b]) else x for x in name]
    assert found == dict(enumerate(name))
    assert len(calls) > 3  # blocks, the first block, and more than one round
