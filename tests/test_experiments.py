"""Baselines, distributed growth, mark-up, SQL surface and streaming forms."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from entity_engine import experiments as E
from entity_engine.functions import surface
from entity_engine.functions.tokens import tokenize
from entity_engine.operators import asof, baselines, bootstrap, clustering, distributed, extractor
from entity_engine.operators.boosting import BoostConfig, Learner, TokenSpace
from entity_engine.sources import markup
from entity_engine.streaming import entities
from test_engine import oracle, plain  # noqa: F401

SPANS = "doc_id long, field string, start int, len int"


@pytest.mark.parametrize("name", ["q11_tail_assignment", "q24_reweight_once", "q25_wildcard_prefilter", "q27_pairing_starred", "q28_span_confidence", "q75_agreement_hashed", "q77_token_offsets", "q78_model_round_trip", "q79_markup", "q80_contamination_guard", "q81_pairing_forms", "q36_lenient_score", "q48_page_text", "q58_stream_windows", "q59_asof_events"])
def test_against_duckdb(spark, sf_dir, oracle, name):  # noqa: F811
    df = E.QUERIES[name](spark, sf_dir)
    cols = sorted(df.columns)
    ours = sorted(repr([plain(r[c]) for c in cols]) for r in df.collect())
    sql = oracle.sql(E.ORACLE[name])
    assert ours == sorted(repr([plain(x[sql.columns.index(c)]) for c in cols]) for x in sql.fetchall())


def test_distributed_growth_equals_growth_in_a_task(spark):
    texts = [(k, f"today {a} {b} paid {k % 7} to mr . {b} of {c}") for k, (a, b, c) in enumerate([("Red", "Ring", "Oslo"), ("old", "Bolt", "Rome"), ("Hot", "Gear", "Bonn"), ("new", "Rod", "Kiel")] * 3)]
    toks = tokenize(spark.createDataFrame(texts, "doc_id long, text string"))
    marks = spark.createDataFrame([(k, 8) for k, _ in texts if k % 4 != 3], "doc_id long, gap int")
    cfg = BoostConfig(rounds=3, lookahead=1, max_part=2)
    got = distributed.train_list(distributed.windows(toks, marks), cfg)
    docs = [list(r.toks) for r in toks.orderBy("doc_id").collect()]
    space = TokenSpace(docs)
    y = np.concatenate([[g == 8 and k % 4 != 3 for g in range(len(d) + 1)] for k, d in enumerate(docs)])
    want = Learner(space, y, cfg).train()
    assert got and [x[:3] for x in got] == [x[:3] for x in want]
    assert all(math.isclose(a[3], b[3], rel_tol=1e-9) for a, b in zip(got, want, strict=True))


def test_alternating_reassignment_never_falls(spark):
    rnd = np.random.default_rng(5)
    rows = [(f"x{i}", "LR"[j % 2], f"y{j}", int(n)) for i in range(15) for j in range(12) if (n := rnd.poisson(2))]
    _, scores = baselines.alternate_kl(spark.createDataFrame(rows, "x string, side string, y string, n long"), 4, 4)
    mi = [r.mi for r in scores.orderBy("step").collect()]
    assert len(mi) == 5 and all(b >= a - 1e-9 for a, b in zip(mi, mi[1:], strict=False)) and mi[-1] > mi[0]


def test_merging_takes_the_least_loss_each_time(spark):
    m = np.random.default_rng(6).poisson(3, (7, 5)).astype(float)

    def info(groups):
        t = np.array([m[g].sum(0) for g in groups])
        return float((baselines._f(t).sum() - baselines._f(t.sum(1)).sum() - baselines._f(t.sum(0)).sum() + baselines._f(t.sum())) / t.sum())

    groups = [[i] for i in range(7)]
    while len(groups) > 3:
        options = [(info([g for k, g in enumerate(groups) if k not in (a, b)] + [groups[a] + groups[b]]), -a, -b) for a in range(len(groups)) for b in range(a + 1, len(groups))]
        _, a, b = max(options)
        groups = [g for k, g in enumerate(groups) if k not in (-a, -b)] + [groups[-a] + groups[-b]]
    got = baselines.merge_terms(m, 3)
    assert {frozenset(np.flatnonzero(got == c).tolist()) for c in range(3)} == {frozenset(g) for g in groups}
    rows = spark.createDataFrame([("a", "L", "b", 1)], "x string, side string, y string, n long")
    with pytest.raises(ValueError):
        baselines.agglomerate(rows, 1, most=0)


def test_markup_round_trip(spark):
    toks = tokenize(spark.createDataFrame([(1, "Mr. Ring of Gear Co < 7"), (2, "plain"), (3, None)], "doc_id long, text string"))
    spans = spark.createDataFrame([(1, "PERSON", 2, 1), (1, "ORGANIZATION", 4, 2)], SPANS)
    made = markup.render(toks, spans)
    assert {r.doc_id: r.markup for r in made.collect()} == {1: "Mr . <PERSON>Ring</PERSON> of <ORGANIZATION>Gear Co</ORGANIZATION> < 7", 2: "plain", 3: ""}
    docs, back = markup.read_markup(made)
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, spans.collect()))
    assert {r.doc_id: r.text for r in docs.collect()}[1] == "Mr . Ring of Gear Co < 7"


MODEL = {"PERSON": {k: [(("mr", "."), ("<Cap>",), 1.0)] if k.startswith("init") else [(("<Cap>",), ("of",), 1.0)] for k in extractor.LISTS}}


def test_as_of_join_of_ties_nulls_and_units(spark):
    at = lambda d, h: f"2024-01-{d:02d} {h:02d}:00:00"
    frame = lambda rows: spark.createDataFrame(rows, "id long, k long, t string").withColumn("t", F.to_timestamp("t"))
    left = frame([(1, 1, at(1, 5)), (2, 1, at(1, 4)), (3, 1, at(9, 0)), (4, 2, at(1, 1)), (5, None, at(1, 1)), (6, 1, None), (3, 1, at(9, 0))])
    right = frame([(10, 1, at(1, 5)), (11, 1, at(1, 5)), (12, 1, at(3, 0)), (13, 2, at(1, 2)), (14, None, at(1, 1))])
    got = sorted((r.id, r.last_id) for r in asof.as_of(left, right, "k", "t", ["id"], "id").collect())
    assert got == [(1, 11), (2, None), (3, 12), (3, 12), (4, None), (5, None), (6, None)]
    assert asof.as_of(left.limit(0), right, "k", "t", ["id"], "id").count() == 0


def test_bootstrapping_adds_strings_of_like_contexts(spark):
    names = ["Ring", "Bolt", "Gear", "Rod"]
    texts = [(k, f"today mr . {names[k % 4]} of Oslo spoke to trader Kiel") for k in range(24)]
    toks = tokenize(spark.createDataFrame(texts, "doc_id long, text string"))
    seeds = spark.createDataFrame([("PERSON", 1, "ring"), ("PERSON", 1, "bolt")], "field string, len int, surface string")
    got = {r.surface: r.round for r in bootstrap.self_train(toks, seeds, ("PERSON",), BoostConfig(rounds=4, lookahead=1), rounds=1).collect()}
    assert got == {"ring": 0, "bolt": 0, "gear": 1, "rod": 1}


def test_sql_surface(spark):
    surface.register(spark)
    assert tuple(spark.sql("select norm_token('Ring'), fold_token('1,200'), token_shape('Ab9'), f1(0.5, 1.0), f1(0, 0)").first()) == ("ring", "*num*", "Aa0", 2 / 3, 0.0)
    surface.register_extractor(spark, MODEL, {"PERSON": {1: 1.0}})
    got = spark.sql("select * from extract_entities(array('Mr', '.', 'Ring', 'of'))").collect()
    assert [(r.field, r.start, r.len) for r in got] == [("PERSON", 2, 1)]


def test_stream_equals_batch(spark, tmp_path):
    docs = spark.createDataFrame([(k, f"said mr . {n} of it") for k, n in enumerate(["Ring", "Bolt", "rod", "Gear"])], "doc_id long, text string")
    docs.repartition(3).write.parquet(str(tmp_path / "in"))
    lengths = spark.createDataFrame([("PERSON", 1, 1, 1.0)], "field string, len int, n long, prob double")
    stream = entities.extract_stream(spark.readStream.schema(docs.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")), MODEL, lengths)
    query = stream.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    query.awaitTermination()
    batch = extractor.predict(tokenize(docs), MODEL, lengths)
    got = sorted(map(tuple, spark.read.parquet(str(tmp_path / "out")).collect()))
    assert got == sorted(map(tuple, batch.collect())) and len(got) == 3


def test_one_sense_over_turns(spark, tmp_path):
    schema = "conv_id long, turn long, toks array<string>, spans array<struct<field:string,start:int,len:int>>"
    rows = [(1, 0, ["Ring", "spoke"], [("PERSON", 0, 1)]), (1, 1, ["then", "Ring", "left"], []), (2, 0, ["Ring"], [])]
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = entities.one_sense_turns(spark.readStream.schema(schema).parquet(str(tmp_path / "in")))
    query = stream.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    query.awaitTermination()
    got = sorted(map(tuple, spark.read.parquet(str(tmp_path / "out")).collect()))
    assert got == [(1, 0, "PERSON", 0, 1), (1, 1, "PERSON", 1, 1)]


def test_tail_is_the_plain_argmax(spark):
    rnd = np.random.default_rng(8)
    rows = [(f"t{i}", "L", f"y{j}", int(n)) for i in range(20) for j in range(6) if (n := rnd.poisson(1.5))]
    co = spark.createDataFrame(rows, "x string, side string, y string, n long")
    core = spark.createDataFrame([("X", f"t{i}", i % 3) for i in range(8)] + [("L", f"y{j}", j % 2) for j in range(6)], "side string, symbol string, cluster int")
    got = {r.term: r.cluster for r in clustering.assign_tail(co.filter(~F.col("x").isin(*[f"t{i}" for i in range(8)])), core, co, 3).collect()}
    table, v = np.zeros((3, 2)), {}
    for x, _, y, n in rows:
        i, j = int(x[1:]), int(y[1:]) % 2
        if i < 8:
            table[i % 3, j] += n
        else:
            v.setdefault(x, np.zeros(2))[j] += n
    f = baselines._f
    for x, w in v.items():
        gain = [(f(table[c] + w) - f(table[c])).sum() - (f(table[c].sum() + w.sum()) - f(table[c].sum())) for c in range(3)]
        assert got[x] == int(np.argmax(np.round(gain, 9)))


def test_ablations_use_clusters_however_many_terms_there_are(spark, sf_dir, monkeypatch):
    from entity_engine import workloads as W
    from entity_engine.functions.tokens import fold_numeric

    toks = W.parts(spark, sf_dir)[0].unionByName(W.parts(spark, sf_dir)[1]).select(F.explode("toks").alias("t"))
    terms = toks.select(fold_numeric(F.col("t")).alias("term")).distinct().unionByName(spark.createDataFrame([("in-no-note",)], "term string"))
    kinds = terms.select("term", F.when(F.col("term").rlike(W.ledger.SURNAME_PATTERN), 0).when(F.col("term").rlike(W.ledger.GIVEN_PATTERN), 1).otherwise(2).alias("cluster")).cache()
    sizes, real = [], W.with_clusters
    monkeypatch.setattr(W, "term_clusters", lambda *a, **k: kinds)
    monkeypatch.setitem(E.PRESETS, "long", BoostConfig(rounds=12, lookahead=1))

    def rows(**most):
        monkeypatch.setattr(W, "with_clusters", lambda data, x: sizes.append(x.count()) or real(data, x, **most))
        return sorted(E.q72_cluster_ablations(spark, sf_dir).collect())

    few = rows()
    assert few == rows(most=1) and set(sizes) == {kinds.count() - 1}
    by = {k: [r.asDict() | {"clusters": ""} for r in few if r.clusters == k] for k in ("none", "folded, with tail")}
    assert by["none"] != by["folded, with tail"]
