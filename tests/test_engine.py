"""The extraction engine: oracle comparison, worked patterns, invariants."""

import itertools
import math

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from entity_engine import workloads as W
from entity_engine.functions.wildcards import DEFAULT, holds, test as wildcard
from entity_engine.operators import clustering as C
from entity_engine.operators import evaluate, extractor
from entity_engine.operators.boosting import BoostConfig, Learner, TokenSpace, parse, render, score
from entity_engine.plans.ledger import TABLES


@pytest.fixture(scope="module")
def oracle(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    return round(v, 5) if isinstance(v, float) else int(v) if hasattr(v, "__int__") and not isinstance(v, (bool, str)) else v


@pytest.mark.parametrize("name", ["q04_wildcard_profile", "q05_fold_numeric", "q09_mi_hash_partition", "q17_ledger_gold", "q18_splits", "q21_detector_match", "q22_boundary_strength", "q29_overlap_one_shot", "q32_stopword_filter", "q33_one_sense", "q34_name_sequence_probe", "q37_rollup_all", "q38_confusion", "q39_beta_interval", "q70_detector_support", "q71_corpus_stats"])
def test_against_duckdb(spark, sf_dir, oracle, name):
    df = W.QUERIES[name](spark, sf_dir)
    cols = sorted(df.columns)
    ours = sorted(repr([plain(r[c]) for c in cols]) for r in df.collect())
    sql = oracle.sql(W.ORACLE[name])
    theirs = sorted(repr([plain(x[sql.columns.index(c)]) for c in cols]) for x in sql.fetchall())
    assert ours == theirs


def test_wildcards_agree_in_both_forms(spark):
    toks = ["Widget", "NATION", "rod", "7", "112,946", "%", "A", "é", "x9", "a"]
    df = spark.createDataFrame([(t,) for t in toks], "tok string").select("tok", *[wildcard(w, F.col("tok")).alias(w) for w in DEFAULT])
    for r in df.collect():
        assert {w for w in DEFAULT if r[w]} == set(holds(r.tok)), r.tok


def test_worked_patterns():
    space = TokenSpace([["Hello", "Mr", ".", "Widget"], ["Ms", ".", "Rod"]])
    special = parse("[mr .][widget]")
    general = parse("[<Any> .][<Cap>]")
    assert render(*special) == "[mr .][widget]"
    assert space.matches(*special, space.gaps).sum() == 1
    assert space.matches(*general, space.gaps).sum() == 2
    assert space.matches((), (), space.gaps).all()


def test_growth_reaches_the_best_short_detector():
    rnd = np.random.default_rng(3)
    docs = [[str(rnd.choice(["a", "B", "c", "D"])) for _ in range(8)] for _ in range(12)]
    space = TokenSpace(docs)
    y = rnd.random(len(space.gaps)) < 0.3
    learner = Learner(space, y, BoostConfig(rounds=1, lookahead=2, max_part=2, max_len=2))
    left, right, rows = learner.grow()
    got = score(learner.w[rows][y[rows]].sum(), learner.w[rows][~y[rows]].sum())
    elements = ["a", "b", "c", "d", "<Cap>", "<Uncap>", "<Any>", "<Alpha>", "<ANum>", "<Schar>", "<AllCap>"]
    best = max(score(learner.w[m & y].sum(), learner.w[m & ~y].sum()) for e in elements for side in (0, 1) for m in [space.matches((e,) if side == 0 else (), (e,) if side else (), space.gaps)])
    assert got >= best - 1e-12


def _partition(m, cx, cy, kx, ky):
    x, y = np.nonzero(m)
    return C.Partition(x, y, m[x, y], cx, cy, kx, ky)


def test_quench_leaves_no_improving_move():
    rnd = np.random.default_rng(1)
    m = rnd.poisson(2, (20, 30)).astype(float)
    p = _partition(m, np.arange(20) % 4, np.arange(30) % 4, 4, 4)
    before = p.objective()
    at, v = p.row(0, 3)
    gain = p.gains(0, 3, at, v)[1]
    assert math.isclose(gain, p.gain(0, 3, 1, at, v), abs_tol=1e-12)
    p.move(0, 3, 1, at, v)
    assert math.isclose(p.objective() - before, gain, abs_tol=1e-9)
    p.anneal(C.AnnealConfig(kx=4, ky=4, temperatures=4), 3)
    p.quench(1e-12)
    now, c = p.objective(), [s.cluster.copy() for s in p.sides]
    assert math.isclose(now, _partition(m, *c, 4, 4).objective(), abs_tol=1e-9)
    assert all(sorted(s.members[k]) == np.flatnonzero(s.cluster == k).tolist() for s in p.sides for k in range(4))
    for axis, to in itertools.product((0, 1), range(4)):
        for s in range(m.shape[axis]):
            other = [x.copy() for x in c]
            other[axis][s] = to
            assert _partition(m, *other, 4, 4).objective() <= now + 1e-9


def test_annealing_finds_planted_classes(spark):
    """Two kinds of words in two kinds of places: the clusters are the kinds."""
    rnd = np.random.default_rng(4)
    rows = [(k, f"the {rnd.choice(['red', 'old', 'new'])} {rnd.choice(['ring', 'bolt', 'rod'])} of {rnd.choice(['rome', 'oslo', 'bonn'])}") for k in range(300)]
    terms = C.clustering_terms(extractor_tokens(spark, rows))
    core, tail, scores = C.cocluster(terms, 20, C.AnnealConfig(kx=5, ky=6, restarts=2))
    of = {r.symbol: r.cluster for r in core.filter("side = 'X'").collect()}
    assert all(len({of[w] for w in kind}) == 1 for kind in (("red", "old", "new"), ("ring", "bolt", "rod"), ("rome", "oslo", "bonn")))
    assert all(r.mi > r.mi_start for r in scores.collect()) and core.filter("best > 1e-7").count() == 0 and tail.count() == 0


def extractor_tokens(spark, rows):
    from entity_engine.functions.tokens import tokenize

    return tokenize(spark.createDataFrame(rows, "doc_id long, text string"))


def test_user_wildcards_and_saved_models(spark, tmp_path):
    rows = [(k, f"today {'Mr' if k % 2 else 'Ms'} {n} left {p}") for k, (n, p) in enumerate([("Ring", "Rome"), ("Bolt", "Oslo"), ("Gear", "Bonn"), ("Rod", "Kiel")] * 4)]
    toks = extractor_tokens(spark, rows)
    spans = spark.createDataFrame([(k, "PERSON", 2, 1) for k, _ in rows], "doc_id long, field string, start int, len int")
    words = {"Honorific": {"mr", "ms"}}
    data = extractor.annotated(toks, spans)
    model = extractor.fit(data, ("PERSON",), BoostConfig(rounds=3, lookahead=1), words=words, min_count=1)
    assert model.filter("list = 'init' and exists(left, e -> e = '<Honorific>')").count() > 0
    lengths = extractor.length_histogram(spans)
    extractor.save(str(tmp_path / "m"), model, lengths, {"ring": 1}, words)
    again = extractor.load(spark, str(tmp_path / "m"))
    assert sorted(map(repr, again[0].collect())) == sorted(map(repr, model.collect())) and again[2:] == ({"ring": 1}, words)
    new = extractor_tokens(spark, [(9, "now Mr Anvil left it"), (10, "now Dr Anvil left it")])
    found = {r.doc_id for r in extractor.predict(new, extractor.compacted(again[0]), again[1], words=again[3]).filter("start = 2").collect()}
    assert 9 in found


def test_clusters_joined_to_tokens_equal_clusters_by_term(spark, sf_dir):
    data = W.parts(spark, sf_dir)[0].limit(40)
    terms = C.clustering_terms(data.select("doc_id", "toks")).select(F.explode("terms").alias("term")).distinct()
    terms = terms.select("term", F.when(F.col("term").rlike(W.ledger.SURNAME_PATTERN), 0).when(F.col("term").rlike(W.ledger.GIVEN_PATTERN), 1).otherwise(2).alias("cluster"))
    same, by_term = W.with_clusters(data, terms)
    marked, none = W.with_clusters(data, terms, most=1)
    assert same is data and none is None
    cfg = BoostConfig(rounds=5, lookahead=1)
    models = [sorted(map(repr, extractor.fit(x, ("PERSON",), cfg, clusters=c).collect())) for x, c in ((data, by_term), (marked, None))]
    assert models[0] == models[1] and any("<C" in r for r in models[0])


def test_lift_and_agreement(spark):
    scores = "field string, f1 double, p double, r double, p_lo double, p_hi double, r_lo double, r_hi double"
    a = spark.createDataFrame([("X", 0.5, 0.5, 0.5, 0.4, 0.6, 0.4, 0.6), ("Y", 0.5, 0.5, 0.5, 0.4, 0.6, 0.4, 0.6)], scores)
    b = spark.createDataFrame([("X", 0.7, 0.8, 0.6, 0.7, 0.9, 0.5, 0.7)], scores)
    rows = {r.field: r for r in evaluate.lift(a, b).collect()}
    assert math.isclose(rows["X"].f1_lift, 0.2) and rows["X"].p_significant and not rows["X"].r_significant and math.isclose(rows["Y"].r_lift, -0.5)
    terms = spark.createDataFrame([(f"t{k}", k % 2) for k in range(8)], "term string, cluster int")
    same = evaluate.cluster_agreement(terms, terms.withColumnRenamed("cluster", "class")).first()
    other = evaluate.cluster_agreement(terms, spark.createDataFrame([(f"t{k}", k // 4) for k in range(8)], "term string, class int")).first()
    assert math.isclose(same.purity, 1) and math.isclose(same.nmi, 1) and math.isclose(other.purity, 0.5) and abs(other.nmi) < 1e-12


def test_analytic_measures(spark):
    even = spark.range(5).withColumn("n", F.lit(1))
    assert math.isclose(C.entropy(even).first()[0], math.log(5))
    grid = spark.range(4).crossJoin(spark.range(3).withColumnRenamed("id", "y")).withColumn("n", F.lit(2))
    assert abs(C.mutual_information(grid, ["id"], ["y"]).first()[0]) < 1e-12
    same = spark.range(4).withColumn("y", F.col("id")).withColumn("n", F.lit(3))
    assert math.isclose(C.mutual_information(same, ["id"], ["y"]).first()[0], math.log(4))


def test_beta_quantile_inverts_binomial_tail():
    for s, f in ((0, 0), (0, 5), (5, 0), (9, 3)):
        for q in (0.025, 0.5, 0.975):
            x = evaluate.beta_quantile(q, s + 1, f + 1)
            n = s + f + 1
            tail = sum(math.comb(n, k) * x**k * (1 - x) ** (n - k) for k in range(s + 1, n + 1))
            assert math.isclose(tail, q, abs_tol=1e-6)


def test_overlaps_greedy_is_the_plain_loop(spark):
    rnd = np.random.default_rng(2)
    rows = [(int(rnd.integers(6)), "F", int(rnd.integers(20)), int(rnd.integers(1, 5)), float(rnd.integers(50)) / 7) for _ in range(120)]
    df = spark.createDataFrame(rows, "doc_id long, field string, start int, len int, conf double").dropDuplicates()
    got = {tuple(r) for r in extractor.resolve_overlaps(df).collect()}
    want = set()
    for r in sorted({tuple(x) for x in df.collect()}, key=lambda r: (-r[4], -r[3], r[2])):
        if not any(k[0] == r[0] and k[2] < r[2] + r[3] and r[2] < k[2] + k[3] for k in want):
            want.add(r)
    assert got == want


def test_learned_models_and_what_clusters_add(spark, sf_dir):
    """With plain greedy growth: each field is found, and clusters of all notes raise recall of names."""
    train, _, test = W.parts(spark, sf_dir)
    terms = C.clustering_terms(extractor_tokens(spark, [(r.doc_id, r.text) for r in W.ledger.notes(spark, sf_dir).select("doc_id", "text").collect()]))
    core, tail, _ = C.cocluster(terms, 300, C.AnnealConfig(kx=30, ky=30, restarts=1))
    clusters = W.with_clusters(train, core.filter("side = 'X'").select(F.col("symbol").alias("term"), "cluster").unionByName(tail))[1]
    from entity_engine.experiments import _run

    cfg = BoostConfig(rounds=150, lookahead=1)
    base = {r.field: r for r in evaluate.prf(_run(train, test, W.ledger.FIELDS, cfg)).collect()}
    clust = {r.field: r for r in evaluate.prf(_run(train, test, ("PERSON", "ORGANIZATION", "LOCATION"), cfg, clusters=clusters)).collect()}
    assert all(base[f].f1 > 0.5 for f in ("DATE", "MONEY", "PERCENT")) and all(r.p > 0.5 for r in base.values() if r.tp), {k: (r.p, r.r) for k, r in base.items()}
    assert sum(clust[f].r - base[f].r for f in clust) > 0, ({k: r.r for k, r in base.items()}, {k: r.r for k, r in clust.items()})


def test_name_runs_by_members_and_by_pattern(spark):
    from entity_engine.operators import probe

    toks = extractor_tokens(spark, [(1, "Mr . S . Melan met Lana Boman Rolan , not Lana"), (2, ""), (3, "Ring")])
    want = {(1, "PERSON", 2, 3), (1, "PERSON", 6, 3)}
    for shape in (probe.by_members(["lana"], ["melan", "boman", "rolan"]), probe.by_pattern("^lana$", "^(mel|bom|rol)an$")):
        assert {tuple(r) for r in probe.name_runs(toks, shape).collect()} == want
