"""Plans and figures that only matter on large tables."""

from __future__ import annotations

import sys

import pytest

sys.path.insert(0, __file__.rsplit("/", 2)[0])


def joins(df) -> str:
    """The hash joins with a broadcast side in the plan; the session's threshold is Spark's own."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan
    return [x.strip()[:120] for x in plan.split("\n") if "BroadcastHashJoin" in x]


def test_stopword_filter_is_not_broadcast(spark, sf_dir):
    from entity_engine import workloads

    assert joins(workloads.q32_stopword_filter(spark, sf_dir)) == []


def test_lenient_score_is_not_broadcast(spark, sf_dir):
    from entity_engine import experiments

    assert joins(experiments.q36_lenient_score(spark, sf_dir)) == []


def test_confusion_is_not_broadcast(spark, sf_dir):
    from entity_engine import workloads

    assert joins(workloads.q38_confusion(spark, sf_dir)) == []


def test_corpus_stats_is_not_broadcast(spark, sf_dir):
    from entity_engine import workloads

    # what is left is by part and field: a row for each
    assert all("part#" in x for x in joins(workloads.q71_corpus_stats(spark, sf_dir)))


def test_drift_is_not_broadcast(spark, sf_dir):
    from entity_engine import experiments

    assert joins(experiments._by_era(spark, sf_dir)) == []


def test_tail_is_assigned_without_a_row_for_each_cluster(spark):
    import math

    from entity_engine.operators import clustering

    core = [("X", f"w{k}", k % 5) for k in range(20)] + [(s, f"w{k}", (3 * k + len(s)) % 4) for s in "LR" for k in range(20)]
    cells = [(f"w{a}" if a < 20 else f"t{a}", s, f"w{b}", 1 + (a * 7 + b * 3 + (s == "L")) % 11) for a in range(60) for s in "LR" for b in range(20) if (a * b + a + b) % 3]
    cooc = spark.createDataFrame(cells, "x string, side string, y string, n long")
    found = clustering.assign_tail(cooc.filter("x like 't%'"), spark.createDataFrame(core, "side string, symbol string, cluster int"), cooc, 6)
    assert "Generate" not in found._jdf.queryExecution().executedPlan().toString()

    f = lambda n: n * math.log(n) if n else 0.0
    cx, cy = ({(s if s != "X" else "", w): c for s, w, c in core if (s == "X") == own} for own in (True, False))
    table, row = {}, {}
    for x, s, y, n in cells:
        key = (cx["", x], cy[s, y]) if x[0] == "w" else None
        own = table if key else row.setdefault(x, {})
        key = key or cy[s, y]
        own[key] = own.get(key, 0) + n

    def gain(v, c):
        total = sum(n for (k, _), n in table.items() if k == c)
        return round(sum(f(table.get((c, y), 0) + n) - f(table.get((c, y), 0)) for y, n in v.items()) - f(total + sum(v.values())) + f(total), 9)

    assert {r.term: r.cluster for r in found.collect()} == {x: max(range(6), key=lambda c: (gain(v, c), -c)) for x, v in row.items()}
    few = clustering._assigned(found.sparkSession.createDataFrame([("a", [0], [2]), ("b", [0, 1], [1, 4]), ("c", [1], [3])], "term string, cy array<int>, v array<long>").toPandas(), __import__("numpy").array([[3.0, 1.0], [1.0, 5.0]]), most=1)
    assert few.cluster.tolist() == [0, 1, 1]


def test_normalized_weights_read_the_given_tables(spark, sf_dir):
    from entity_engine import experiments

    df = experiments.q31_normalized_weights(spark, sf_dir)
    assert df.inputFiles()
    rows = df.collect()
    assert len({(r.field, r.list) for r in rows}) == 14
    for key in {(r.field, r.list) for r in rows}:
        assert abs(sum(r.conf for r in rows if (r.field, r.list) == key) - 1) < 1e-6


def test_one_sense_is_not_broadcast(spark, sf_dir):
    from entity_engine import workloads

    assert joins(workloads.q33_one_sense(spark, sf_dir)) == []


def _made(n=40, size=14, seed=4):
    import numpy as np

    from entity_engine.operators.boosting import TokenSpace

    rnd = np.random.default_rng(seed)
    words = ["a", "B", "c", "Dd", "ee", "7", ".", "Mr", "of", "Xx", "yy", "Zz"]
    docs = [[words[min(int(rnd.exponential(4)), len(words) - 1)] for _ in range(size)] for _ in range(n)]
    space = TokenSpace(docs, {"b": 0, "dd": 0, "xx": 1, "zz": 1})
    return space, rnd.random(len(space.gaps)) < 0.25


def test_look_ahead_finds_the_best_of_all_in_every_round():
    import numpy as np

    from entity_engine.operators.boosting import BoostConfig, Learner, Place, confidence, score

    space, y = _made(20, 9)
    names = [x for x in space.literals if x] + [f"<{x}>" for x in [*space.masks, "C0", "C1"]]
    learner, seen = Learner(space, y, BoostConfig(lookahead=3)), set()
    for _ in range(25):
        for side in (0, 1):
            root = learner.kept.setdefault(((), (), side), Place(learner, np.arange(len(y)), side, 0))
            at = [[space.holds_at(e, space.gaps - 1 - k if side == 0 else space.gaps + k) for e in names] for k in range(3)]
            value = lambda m: score(learner.w[m & y].sum(), learner.w[m & ~y].sum())
            best = max(value(x) for a in at[0] for b in at[1] if (a & b & y).any() for x in [a, a & b, *(a & b & c for c in at[2])])
            assert abs(learner._ahead(root, 3, 0.0)[0] - best) < 1e-8
        left, right, rows = learner.grow()
        assert np.array_equal(rows, np.flatnonzero(space.matches(left, right, space.gaps)))
        seen.add((left, right))
        learner.reweight(rows, confidence(learner.w[rows][y[rows]].sum(), learner.w[rows][~y[rows]].sum(), 1 / (2 * len(y))))
    assert len(seen) > 10 and root.most


def test_learner_looks_again_only_where_something_can_be_better(monkeypatch):
    from entity_engine.operators import boosting

    space, y = _made()
    looks, plain = [0], boosting.Learner._ahead

    def counted(self, *args):
        looks[0] += 1
        return plain(self, *args)

    monkeypatch.setattr(boosting.Learner, "_ahead", counted)
    learner = boosting.Learner(space, y, boosting.BoostConfig(rounds=40))
    assert len(learner.train()) == 40
    assert looks[0] / 40 < 400  # 216; 1082 where rounds know nothing of each other
    # places that aren't kept and weights that start anew change nothing
    want = boosting.Learner(space, y, boosting.BoostConfig(rounds=10)).train()
    monkeypatch.setattr(boosting, "MOST_KEPT", 3000)
    monkeypatch.setattr(boosting, "DENSE", 0)
    assert [x[:3] for x in boosting.Learner(space, y, boosting.BoostConfig(rounds=10)).train()] == [x[:3] for x in want]


def test_detection_takes_many_notes_at_once():
    import numpy as np
    import pandas as pd

    from entity_engine.operators import extractor
    from entity_engine.operators.boosting import TokenSpace

    pdf = pd.DataFrame({"doc_id": range(5000), "toks": [["Mr", ".", f"N{k % 7}", "paid", str(k)] for k in range(5000)]})
    assert [len(x) for x in extractor.batches(pdf)] == [5000]
    few = list(extractor.batches(pdf, 12))
    assert {len(x) for x in few} == {2} and pd.concat(few).equals(pdf)
    assert [len(x) for x in extractor.batches(pd.DataFrame({"toks": [["a"] * 9, ["b"], ["c"], []]}), 2)] == [1, 3]
    docs = pdf.toks.tolist()[:50]
    lists = {"init": [(("mr", "."), ("<Cap>",), 1.0), ((), ("<Num>",), 0.5), ((), (), 0.1), (("<C3>", "<Cap>"), (), 2.0), (("<Nope>",), (), 3.0)], "term_star": [(("<Begin>",), ("<Uncap>",), 1.0)]}
    whole = extractor.boundaries(TokenSpace(docs), lists, True)
    single = [extractor.boundaries(TokenSpace([d]), lists, True) for d in docs]
    assert all(np.array_equal(whole[k], np.concatenate([s[k] for s in single])) for k in whole)
    edges = {x: [((), (), 0.1)] for x in ("init", "term")} | {"init_star": [((), ("<End>",), 1.0), (("<End>",), (), 2.0)], "term_star": [(("<Begin>",), (), 1.0), ((), ("<Begin>",), 2.0)]}
    alone, beside = (extractor.boundaries(TokenSpace(d), edges, True) for d in (docs[:1], docs[:2]))
    assert all(beside[k].tolist() == alone[k].tolist() * 2 for k in edges)
    assert alone["init_star"].tolist() == alone["term_star"].tolist()[::-1] and alone["init_star"][[0, -1]].tolist() == [1.0, 2.0]
    assert whole["init"][:6].tolist() == [0.1, 0.1, 1.1, 0.1, 0.6, 0.1]


def test_distributed_growth_makes_no_row_for_a_gap(spark):
    import math

    import numpy as np

    from entity_engine.operators import distributed
    from entity_engine.operators.boosting import BoostConfig, Learner, TokenSpace

    rnd = np.random.default_rng(8)
    words = ["a", "B", "c", "Dd", "<", "7", ".", "Mr", "of", "Été"]
    docs = [[words[min(int(rnd.exponential(3)), len(words) - 1)] for _ in range(int(rnd.integers(0, 9)))] for _ in range(60)]
    marks = sorted({(k, g) for k, d in enumerate(docs) for g in range(len(d) + 1) if rnd.random() < (0.8 if d[g : g + 1] in (["B"], ["7"]) or d[max(g - 1, 0) : g] in (["Mr"], ["of"]) else 0.02)})
    toks = spark.createDataFrame(list(enumerate(docs)), "doc_id long, toks array<string>").repartition(5)
    rows = distributed.windows(toks, spark.createDataFrame([*marks, *marks[:5], (3, 50), (999, 0)], "doc_id long, gap int"))
    assert "Generate" not in rows._jdf.queryExecution().executedPlan().toString() and rows.count() == len(docs)
    cfg = BoostConfig(rounds=6, lookahead=1, max_part=3)
    got = distributed.train_list(rows, cfg)
    y = np.array([(k, g) in set(marks) for k, d in enumerate(docs) for g in range(len(d) + 1)])
    want = Learner(TokenSpace(docs), y, cfg).train()
    assert len(got) > 3 and [x[:3] for x in got] == [x[:3] for x in want]
    assert all(math.isclose(a[3], b[3], rel_tol=1e-9) for a, b in zip(got, want, strict=True))


def test_core_of_clusters_is_not_made_again_without_a_tail(spark, sf_dir, monkeypatch):
    from entity_engine import workloads
    from entity_engine.operators import clustering

    calls, plain = [], clustering.cocluster
    monkeypatch.setattr(clustering, "cocluster", lambda *args: calls.append(args) or plain(*args))
    small = {"cfg": clustering.AnnealConfig(kx=6, ky=6, sweeps=1.0, restarts=1), "top": 40}
    core, tail, _ = workloads.clustered(spark, sf_dir, **small)
    other, none, _ = workloads.clustered(spark, sf_dir, tail=False, **small)
    assert len(calls) == 1 and tail is not None and none is None
    assert sorted(core.collect()) == sorted(other.collect()) == sorted(plain(clustering.clustering_terms(workloads.tokenize(workloads.cluster_corpus(spark, sf_dir))), 40, small["cfg"], False)[0].collect())


def test_pairs_counted_by_blocks_are_those_of_the_joins(spark):
    import random

    from pyspark.sql import functions as F

    from entity_engine.operators import clustering

    rnd = random.Random(3)
    words = ["a", "b", "*num*", "ä", "c", "dd", ".", "e"]
    docs = [(k, [rnd.choice(words) for _ in range(rnd.choice((0, 1, 2, 9, 300)))], k % 3 == 0) for k in range(400)] + [(400, None, True), (401, ["b"] * 70_000, False)]
    terms = spark.createDataFrame(docs, "doc_id long, terms array<string>, own boolean").repartition(3)
    coded = clustering.blocks(terms).cache()
    ys = ["a", "*num*", "ä", "e"]
    vocab = spark.createDataFrame([(y,) for y in ys], "term string")
    want = clustering.neighbour_counts(terms, None, vocab)
    assert sorted(clustering.block_counts(coded, ys).collect()) == sorted(want.collect())
    assert sorted(clustering.block_counts(coded, ys, ["b", "a", "zz"]).collect()) == sorted(want.filter("x in ('a', 'b')").collect())
    counts = coded.select("own", F.inline(F.arrays_zip("words", "counts"))).groupBy("own", "words").agg(F.sum("counts"))
    assert sorted(counts.collect()) == sorted(terms.select("own", F.explode("terms").alias("words")).groupBy("own", "words").count().collect())


def test_tail_of_own_terms_is_that_part_of_the_whole_tail(spark, sf_dir, monkeypatch):
    """What is collected for the models no longer grows with the words of documents."""
    from pyspark.sql import functions as F

    from entity_engine import workloads
    from entity_engine.functions.tokens import tokenize
    from entity_engine.operators import clustering
    from entity_engine.plans import ledger

    small = {"cfg": clustering.AnnealConfig(kx=5, ky=5, sweeps=1.0, restarts=1), "top": 60}
    part = {r.term: r.cluster for r in workloads.note_clusters(spark, sf_dir, **small).collect()}
    core, tail, _ = workloads.clustered(spark, sf_dir, **small)
    whole = {r.term: r.cluster for r in workloads.term_clusters(spark, sf_dir, **small).collect()}
    notes = {r.t for r in clustering.clustering_terms(tokenize(ledger.notes(spark, sf_dir))).select(F.explode("terms").alias("t")).distinct().collect()}
    again = {r.term: r.cluster for r in workloads.note_clusters(spark, sf_dir, **small).collect()}
    assert tail.count() > 5 * len(again) and set(again) <= notes
    assert again == {k: c for k, c in whole.items() if k in notes}
    names = {r.symbol for r in core.filter("side = 'X'").collect()}
    assert part == {k: c for k, c in whole.items() if k in notes | names}
    monkeypatch.setattr(clustering, "MOST_WANTED", 3)
    rows = [clustering.clustering_terms(tokenize(x)).withColumn("own", F.lit(o)) for x, o in ((ledger.notes(spark, sf_dir), True), (workloads.other_corpus(spark, sf_dir), False))]
    many = clustering.cocluster(rows[0].unionByName(rows[1]), 60, small["cfg"], "own")[1]
    assert {r.term: r.cluster for r in many.collect()} == {k: c for k, c in part.items() if k not in names}


def test_numbers_are_folded_as_by_the_pattern_alone(spark):
    from pyspark.sql import functions as F

    from entity_engine.functions.tokens import NUMBER, NUMERIC, fold_numeric

    odd = ["", "7", "1,000.5", "1,", "9x", "x9", "/", ":", "~", "\x7f", "\u00b2", "\u0663", "\u2167", "\u00bd", "\u00c4B", "Ab", ".5", "\U0001d7d8"]
    df = spark.createDataFrame([(x,) for x in odd + [None]], "tok string")
    plain = F.when(F.col("tok").rlike(NUMERIC), F.lit(NUMBER)).otherwise(F.lower("tok"))
    assert all(r.a == r.b for r in df.select(fold_numeric(F.col("tok")).alias("a"), plain.alias("b")).collect())


def test_stored_results_are_made_once_by_jobs_side_by_side(spark):
    import time

    from entity_engine.plans import store

    calls = []

    def job():
        return store.frame(spark, "side by side", lambda: calls.append(time.sleep(0.2)) or spark.range(3))

    assert [x.count() for x in store.together(spark, job, job)] == [3, 3] and len(calls) == 1


def test_lift_makes_both_feature_sets_side_by_side(spark, sf_dir, monkeypatch):
    import threading

    from pyspark.sql import functions as F

    from entity_engine import workloads

    both, seen = threading.Barrier(2, timeout=60), []

    def found(spark, sf_dir, features="base", *args, **options):
        if len(seen) < 2:
            seen.append(features)
            both.wait()
        return workloads.parts(spark, sf_dir)[1].select("doc_id", F.inline("spans"))

    monkeypatch.setattr(workloads, "found_spans", found)
    rows = workloads.q63_lift(spark, sf_dir).collect()
    assert sorted(seen) == ["base", "clust"] and len(rows) == 7 and all(r.f1_after == 1 and r.f1_lift == 0 for r in rows)


def test_refinements_are_scored_in_one_plan(spark, sf_dir, monkeypatch):
    """The three steps side by side, from given predictions: all partitions that are joined as they are have as many rows' partners."""
    from pyspark.sql import functions as F

    from entity_engine import workloads as W
    from entity_engine.operators import evaluate
    from entity_engine.plans import store

    test = W.parts(spark, sf_dir)[2]
    spans = test.select("doc_id", F.inline("spans")).filter("start < 14").withColumn("conf", F.lit(1.0))
    given = store.frame(spark, f"given spans {sf_dir}", lambda: spans)
    monkeypatch.setattr(W, "found_spans", lambda *a, **k: given)
    rows = {(r.step, r.field): r for r in W.q64_refinements(spark, sf_dir).collect()}
    assert len(rows) == 24 and all(rows["as found", f].fp == 0 for f in W.ledger.FIELDS)
    each = lambda k: sum(rows[k, f].tp + rows[k, f].fp for f in W.ledger.FIELDS)
    more = evaluate.propagate(given, test.select("doc_id", "toks"))
    assert more.columns == given.columns and more.exceptAll(more.distinct()).isEmpty() and given.exceptAll(more).isEmpty()
    assert each("one sense") - each("without stopwords") == more.count() - given.count() > 0


def test_chains_get_codes_and_workers_small_batches(spark, monkeypatch):
    """A chain's counts are one task's: no strings are sent to it, and its results are those of the strings in their order."""
    import random

    import numpy as np
    import pandas as pd

    from entity_engine.operators import clustering as C

    rnd, seen, real = random.Random(5), [], C.cut
    words = [f"w{k}" for k in range(30)] + ["ä", "*num*", "Z", "z", ":", "r"]
    docs = [(k, [rnd.choice(words[: 9 + k % 28]) for _ in range(40)]) for k in range(200)] + [(200, ["alone"] * 1)] * 900
    terms = spark.createDataFrame(docs, "doc_id long, terms array<string>")
    monkeypatch.setattr(C, "cut", lambda df: seen.append(df) or real(df))
    cfg = C.AnnealConfig(kx=5, ky=4, sweeps=2.0)
    core, _, scores = C.cocluster(terms, 25, cfg, tail=False)
    sent = [df for df in seen if "chain" in df.columns][0]._jdf.queryExecution().analyzed().children().head()
    assert {sent.output().apply(k).dataType().simpleString() for k in range(sent.output().size())} == {"int", "bigint"}
    assert int(spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch").rstrip("b")) <= 2 << 20

    vocab = C.vocabulary(terms.select(C.F.explode("terms").alias("cnorm")), 25)
    assert "alone" in {r.term for r in vocab.collect()}
    rows = C.neighbour_counts(terms, vocab, vocab).toPandas().sort_values(["x", "side", "y"])
    (x, xs), (y, ys) = pd.factorize(rows.x, sort=True), pd.factorize(rows.side + ":" + rows.y, sort=True)
    want, mi = {}, []
    for chain in range(cfg.restarts):
        p = C.Partition(x, y, rows.n.to_numpy(float), C._start(list(xs), 5, 1 + chain), C._start(list(ys), 4, 1 + chain), 5, 4)
        p.anneal(cfg, 1 + chain)
        p.quench(cfg.least_gain)
        mi.append(p.objective())
        want[chain] = {("X", s): c for s, c in zip(xs, p.sides[0].cluster, strict=True)} | {(s[0], s[2:]): c for s, c in zip(ys, p.sides[1].cluster, strict=True)}
    assert [r.mi for r in scores.orderBy("chain").collect()] == mi
    assert {(r.side, r.symbol): r.cluster for r in core.collect()} == want[int(np.argmax(mi))]
