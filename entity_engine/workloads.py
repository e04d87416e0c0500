"""Registered queries of the extraction engine and the SQL that the oracle runs for them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import wildcards
from .functions.tokens import exploded, fold_numeric, tokenize
from .operators import clustering, evaluate, extractor, probe
from .operators.boosting import PRESETS, BoostConfig, confidence_column, score_column
from .plans import ledger, store
from .plans.joins import merged
from .sources import pages

#: The registered queries' clustering; the published one (``AnnealConfig()``, 5,000 terms) takes minutes, see the README.
CLUSTERS, TOP = clustering.AnnealConfig(kx=100, ky=100, sweeps=2.0), 1000
FUNCTIONAL = ["the", "of", "mr", "."]


def docs(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", *columns)


def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exploded(tokenize(docs(spark, sf_dir)))


def q01_token_counts(spark, sf_dir):
    return tokens(spark, sf_dir).agg(F.count("*").alias("tokens"), F.countDistinct("tok").alias("types"), F.countDistinct("norm").alias("norms"))


def q02_vocab_top(spark, sf_dir):
    return clustering.vocabulary(tokens(spark, sf_dir).withColumn("cnorm", fold_numeric(F.col("tok"))), 100)


def q03_vocab_coverage(spark, sf_dir):
    counts = tokens(spark, sf_dir).groupBy("norm").agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("types"))
    return counts.select("n", "types", (F.col("n") * F.col("types")).alias("tokens"))


def q04_wildcard_profile(spark, sf_dir):
    return wildcards.profile(tokens(spark, sf_dir))


def q05_fold_numeric(spark, sf_dir):
    return tokens(spark, sf_dir).groupBy(fold_numeric(F.col("tok")).alias("term")).agg(F.count("*").alias("n"))


def cooc(spark, sf_dir):
    return clustering.neighbour_counts(clustering.clustering_terms(tokenize(docs(spark, sf_dir))))


def q06_neighbor_left_right(spark, sf_dir):
    return cooc(spark, sf_dir).groupBy("x", "side").agg(F.sum("n").alias("n"), F.count("*").alias("distinct_neighbours"))


def q07_entropy_terms(spark, sf_dir):
    return clustering.entropy(q05_fold_numeric(spark, sf_dir)).select(F.round("entropy", 6).alias("entropy"))


def q08_mi_raw(spark, sf_dir):
    return clustering.mutual_information(cooc(spark, sf_dir), ["x"], ["side", "y"]).select(F.round("mi", 6).alias("mi"))


def _partitioned(spark, sf_dir, k=20):
    return cooc(spark, sf_dir).select(clustering.hash_partition(F.col("x"), k).alias("cx"), clustering.hash_partition(F.concat("side", "y"), k).alias("cy"), "n")


def q09_mi_hash_partition(spark, sf_dir):
    return clustering.mutual_information(_partitioned(spark, sf_dir), ["cx"], ["cy"]).select(F.round("mi", 6).alias("mi"))


def q12_top_members(spark, sf_dir):
    vocab = q05_fold_numeric(spark, sf_dir)
    return clustering.top_members(vocab.select("term", clustering.hash_partition(F.col("term"), 20).alias("cluster")), vocab)


def other_corpus(spark, sf_dir):
    """(doc_id, text) of what has no annotations beside the notes: documents, visible text of pages, conversations."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    rows = docs(spark, sf_dir)
    for more in (read("pages").select(F.col("page_id").alias("doc_id"), pages.visible_text(F.col("html")).alias("text")), read("conversations").select(F.col("conv_id").alias("doc_id"), "text")):
        rows = rows.unionByName(more)
    return rows


def cluster_corpus(spark, sf_dir):
    """(doc_id, text) of everything without annotations: notes, documents, visible text of pages, conversations."""
    return ledger.notes(spark, sf_dir).select("doc_id", "text").unionByName(other_corpus(spark, sf_dir))


def _cluster_keys(sf_dir, cfg=CLUSTERS, top=TOP, fold=True):
    """Keys of stored clusters: with a whole tail, with that of notes, with none."""
    key = f"clusters {sf_dir} {cfg} {top} {fold}"
    return [key, f"{key} own", f"{key} core"]


def clustered(spark, sf_dir, cfg=CLUSTERS, top=TOP, fold=True, tail=True):
    """(core, tail, scores) of the cluster corpus, made once a session; the core doesn't depend on whether there is a tail.

    tail "own": the terms of notes at least; it is read from a whole one where there is one.
    """
    names = ("core", "tail", "scores") if tail else ("core", "scores")

    def make(path):
        terms = None
        for rows, own in ((ledger.notes(spark, sf_dir), True), (other_corpus(spark, sf_dir), False)):
            rows = clustering.clustering_terms(tokenize(rows), fold).withColumn("own", F.lit(own))
            terms = rows if terms is None else terms.unionByName(rows)
        for name, rows in zip(("core", "tail", "scores"), clustering.cocluster(terms, top, cfg, tail), strict=True):
            if rows is not None:
                rows.write.parquet(f"{path}/{name}")

    keys = _cluster_keys(sf_dir, cfg, top, fold)[: {True: 1, "own": 2, False: 3}[tail]]
    path = store.stored(spark, next((k for k in keys if store.made(spark, k)), keys[-1]), make)
    return [spark.read.parquet(f"{path}/{x}") if x in names else None for x in ("core", "tail", "scores")]


def term_clusters(spark, sf_dir, **options):
    """(term, cluster): core and tail."""
    core, tail, _ = clustered(spark, sf_dir, **options)
    rows = core.filter("side = 'X'").select(F.col("symbol").alias("term"), "cluster")
    return rows.unionByName(tail) if tail is not None else rows


def note_clusters(spark, sf_dir, **options):
    """``term_clusters`` of the terms in notes: models of notes meet no others but those of the core, however many the documents have."""
    whole = store.made(spark, _cluster_keys(sf_dir, **options)[0])
    rows = term_clusters(spark, sf_dir, tail="own", **options)
    return in_notes(spark, sf_dir, rows) if whole else rows


def in_notes(spark, sf_dir, rows):
    """Rows (term, cluster) of the terms that notes have."""
    data = parts(spark, sf_dir)
    toks = data[0].unionByName(data[1]).select(F.explode("toks").alias("tok")).distinct()
    terms = store.frame(spark, f"note terms {sf_dir}", lambda: toks.select(fold_numeric(F.col("tok")).alias("term")).distinct())
    return merged(rows, terms, "term", "left_semi")


def q13_anneal_objective(spark, sf_dir):
    return clustered(spark, sf_dir)[2].select("chain", "mi_start", "mi", "moves")


def q14_clusters(spark, sf_dir):
    return term_clusters(spark, sf_dir)


def q61_quench_local_optimum(spark, sf_dir):
    """Symbols of each side that a single move would still improve."""
    return clustered(spark, sf_dir)[0].groupBy("side").agg(F.sum(F.when(F.col("best") > CLUSTERS.least_gain, 1).otherwise(0)).alias("improving"))


def q15_planted_spans(spark, sf_dir):
    hits = F.array(*[F.struct(F.lit(n).alias("field"), F.size(F.regexp_extract_all("text", F.lit(p), F.lit(0))).cast("long").alias("n")) for n, p in PLANTED.items()])
    return docs(spark, sf_dir).select(F.inline(hits)).groupBy("field").agg(F.sum("n").alias("n"))


#: Planted kinds and their patterns, the same for both engines.
PLANTED = {"EMAIL": r"\p{L}+\.[0-9]+@mail[0-9]+\.example\.com", "PHONE": r"\+[0-9] \([0-9]{3}\) [0-9]{3}-[0-9]{4}", "IPADDR": r"\b[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\b", "CARD": r"\b[0-9]{16}\b", "SECRET": 'token = "[0-9a-f]{40}"'}


def q20_length_histogram(spark, sf_dir):
    return extractor.length_histogram(ledger.gold(spark, sf_dir)).withColumn("prob", F.round("prob", 9))


def _gaps(spark, sf_dir, part=None):
    """Gaps of the ledger notes with the tokens around them and whether a PERSON starts there."""
    notes = tokenize(ledger.notes(spark, sf_dir))
    if part:
        notes = notes.join(ledger.split(spark, sf_dir).filter(F.col("part") == part), "doc_id", "left_semi")
    return extractor.boundary_frame(notes, ledger.gold(spark, sf_dir), "PERSON").select("doc_id", "gap", "y", F.get("left", F.lit(0)).alias("l1"), F.get("right", F.lit(0)).alias("r1"))


def q19_boundary_labels(spark, sf_dir):
    return _gaps(spark, sf_dir).groupBy("y").agg(F.count("*").alias("gaps"), F.sum(F.when(F.col("l1").isNull(), 1).otherwise(0)).alias("at_start"), F.sum(F.when(F.col("r1").isNull(), 1).otherwise(0)).alias("at_end"))


#: Detectors of starts of PERSON that the checks share: left, right, confidence.
DETECTORS = [(("mr", "."), ("<Cap>",), 1.5), (("analyst",), ("<Cap>",), 0.75), ((",",), (), 0.25), ((), ("<Cap>",), 0.5)]


def _detected(spark, sf_dir, detectors):
    """Strengths of fixed detectors at the gaps where any matches."""
    return extractor.detect(tokenize(ledger.notes(spark, sf_dir)), {"PERSON": {"init": detectors}}, starred=False).filter("list = 'init'").select("doc_id", "gap", "strength")


def q21_detector_match(spark, sf_dir):
    """Gaps matched by the fixed detector [mr .][<Cap>], by label."""
    return _detected(spark, sf_dir, DETECTORS[:1]).join(_gaps(spark, sf_dir), ["doc_id", "gap"]).groupBy("y").agg(F.count("*").alias("n"))


def q22_boundary_strength(spark, sf_dir):
    """Gaps by label and by the summed confidence of four fixed detectors."""
    found = _gaps(spark, sf_dir).join(_detected(spark, sf_dir, DETECTORS), ["doc_id", "gap"], "left")
    return found.groupBy("y", F.coalesce("strength", F.lit(0.0)).alias("strength")).agg(F.count("*").alias("n"))


def q23_first_round_scores(spark, sf_dir):
    """Score and confidence of every single literal left of a start gap, under uniform weights."""
    g = _gaps(spark, sf_dir)
    total = F.broadcast(g.agg(F.count("*").alias("b")))
    s = g.filter(F.col("l1").isNotNull()).groupBy("l1").agg(F.sum(F.when(F.col("y"), 1).otherwise(0)).alias("np"), F.sum(F.when(F.col("y"), 0).otherwise(1)).alias("nn")).filter("np > 0").join(total)
    pos, neg, eps = F.col("np") / F.col("b"), F.col("nn") / F.col("b"), 0.5 / F.col("b")
    return s.select(F.col("l1").alias("element"), F.round(score_column(pos, neg), 6).alias("score"), F.round(confidence_column(pos, neg, eps), 6).alias("conf"))


def _fixed(spark, sf_dir):
    """Predictions made from gold by fixed rules, for the measures: some moved, some lost, some with another field."""
    g = ledger.gold(spark, sf_dir)
    k = F.pmod(F.col("doc_id"), F.lit(10))
    return g.filter(k != 3).select("doc_id", F.when((k == 4) & (F.col("field") == "PERSON"), "ORGANIZATION").otherwise(F.col("field")).alias("field"), F.when((k == 5) & (F.col("start") > 0), F.col("start") - 1).otherwise(F.col("start")).alias("start"), "len", (F.lit(1.0) / (1 + F.col("len") + F.col("start"))).alias("conf"))


def q29_overlap_one_shot(spark, sf_dir):
    return extractor.resolve_overlaps(_fixed(spark, sf_dir), by=("doc_id",), policy="one_shot").groupBy("field").agg(F.count("*").alias("n"))


def q30_overlap_greedy(spark, sf_dir):
    return extractor.resolve_overlaps(_fixed(spark, sf_dir), by=("doc_id",)).groupBy("field").agg(F.count("*").alias("n"))


def q35_exact_score(spark, sf_dir):
    s = evaluate.prf(evaluate.score_exact(_fixed(spark, sf_dir), ledger.gold(spark, sf_dir)))
    return s.select("field", *[F.col(c).cast("long").alias(c) for c in ("tp", "fp", "fn")], *[F.round(c, 9).alias(c) for c in ("p", "r", "f1")])


def q37_rollup_all(spark, sf_dir):
    s = evaluate.with_summary(evaluate.score_exact(_fixed(spark, sf_dir), ledger.gold(spark, sf_dir)))
    return s.select("field", *[F.col(c).cast("long").alias(c) for c in ("tp", "fp", "fn")])


def q38_confusion(spark, sf_dir):
    return evaluate.confusion(_fixed(spark, sf_dir), ledger.gold(spark, sf_dir))


def q39_beta_interval(spark, sf_dir):
    """Intervals of precision and recall, from the fixed predictions' counts in hundreds."""
    small = q35_exact_score(spark, sf_dir).select("field", *[F.floor(F.col(c) / 100).cast("long").alias(c) for c in ("tp", "fp", "fn")])
    return evaluate.with_intervals(small).select("field", *[F.round(c, 6).alias(c) for c in ("p_lo", "p_hi", "r_lo", "r_hi")])


def _probe(spark, sf_dir, kind):
    found = probe.name_runs(tokenize(ledger.notes(spark, sf_dir)), kind)
    return evaluate.score_exact(found, ledger.gold(spark, sf_dir).filter("field = 'PERSON'"))


def q34_name_sequence_probe(spark, sf_dir):
    """Runs of first names or initials with a dot, then last names, by the fixed endings of the ledger's names."""
    s = _probe(spark, sf_dir, probe.by_pattern(ledger.GIVEN_PATTERN, ledger.SURNAME_PATTERN))
    return s.select("field", *[F.col(c).cast("long").alias(c) for c in ("tp", "fp", "fn")])


def q62_cluster_probe(spark, sf_dir):
    """The probe with the clusters that hold the most first and last names of the training notes, without learning."""
    train, _, _ = parts(spark, sf_dir)
    terms = term_clusters(spark, sf_dir)
    first, last = probe.name_clusters(train, terms)
    members = {k: [r.term for r in terms.filter(F.col("cluster") == c).select("term").limit(probe.MOST_MEMBERS + 1).collect()] for k, c in (("F", first), ("L", last))}
    return evaluate.prf(_probe(spark, sf_dir, probe.by_members(members["F"], members["L"])))


def parts(spark, sf_dir):
    """(tokenized with spans, by part): the training notes, all others, and those of the test part."""
    data = merged(extractor.annotated(tokenize(ledger.notes(spark, sf_dir)), ledger.gold(spark, sf_dir)), ledger.split(spark, sf_dir), "doc_id")
    data = store.frame(spark, f"annotated {sf_dir}", lambda: data)
    return data.filter("part = 'train'"), data.filter("part <> 'train'"), data.filter("part = 'test'")


#: Terms whose clusters are broadcast; more are joined to the tokens.
MOST_TERMS = 1_000_000


def with_clusters(data: DataFrame, terms: DataFrame, most: int = MOST_TERMS) -> tuple[DataFrame, dict[str, int] | None]:
    """(data, clusters by term), or (data with ``marks``, None) where there are more than ``most`` terms; what is trained and found is the same, as long as both are passed on."""
    rows = terms.limit(most + 1).collect()
    if len(rows) <= most:
        return data, {r.term: r.cluster for r in rows}
    each = data.select("doc_id", F.posexplode("toks").alias("pos", "tok")).withColumn("term", fold_numeric(F.col("tok"))).join(terms, "term", "left")
    marks = each.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("cluster", F.lit(-1)).alias("c")))).alias("m"))
    return data.join(marks.select("doc_id", F.transform("m", lambda x: x["c"]).alias("marks")), "doc_id", "left").withColumn("marks", F.coalesce("marks", F.expr("cast(array() as array<int>)"))), None


def learned(spark, sf_dir, features="base", preset="paper", fields=ledger.FIELDS):
    """(model, lengths, clusters) of the four lists, trained on the training part once a session."""

    def make(path):
        train, _, _ = parts(spark, sf_dir)
        train, clusters = with_clusters(train, note_clusters(spark, sf_dir)) if features == "clust" else (train, None)
        model = extractor.fit(train, fields, PRESETS[preset], clusters=clusters)
        extractor.save(path, model, extractor.length_histogram(train.select("doc_id", F.inline("spans")).filter(F.col("field").isin(*fields))), clusters)

    model, lengths, clusters, _ = extractor.load(spark, store.stored(spark, f"model {sf_dir} {features} {preset} {fields}", make))
    return model, lengths, clusters


def found_spans(spark, sf_dir, features="base", starred=True, joint=False, preset="paper"):
    """Resolved predictions in all notes that didn't train (joint: in the test part, with normalised weights and one winner across fields)."""

    def make():
        model, lengths, clusters = learned(spark, sf_dir, features, preset)
        _, others, test = parts(spark, sf_dir)
        data = test if joint else others
        if features == "clust" and clusters is None:
            data, _ = with_clusters(data, note_clusters(spark, sf_dir))
        ready = extractor.compacted(extractor.normalize_weights(model) if joint else model)
        return extractor.resolve_overlaps(extractor.predict(data, ready, lengths, starred, clusters), by=("doc_id",) if joint else ("doc_id", "field"))

    return store.frame(spark, f"found {sf_dir} {features} {starred} {joint} {preset}", make)


def both_found(spark, sf_dir, **options):
    """``found_spans`` with both feature sets: clusters are made while the base model is trained."""
    parts(spark, sf_dir)
    return store.together(spark, *[lambda f=f: found_spans(spark, sf_dir, f, **options) for f in ("clust", "base")])[::-1]


def _scores(spark, sf_dir, features, starred=True):
    """Exact scores of every field by itself, over all notes that didn't train."""
    gold = parts(spark, sf_dir)[1].select("doc_id", F.inline("spans"))
    return evaluate.with_intervals(evaluate.prf(evaluate.score_exact(found_spans(spark, sf_dir, features, starred), gold))).withColumn("features", F.lit(features))


def q40_train_base(spark, sf_dir):
    return _scores(spark, sf_dir, "base")


def q41_train_clust(spark, sf_dir):
    return _scores(spark, sf_dir, "clust")


def q63_lift(spark, sf_dir):
    """What cluster features add to F1, precision and recall of each field, and whether the intervals are apart."""
    both_found(spark, sf_dir)
    return evaluate.lift(_scores(spark, sf_dir, "base"), _scores(spark, sf_dir, "clust"))


def lenient(spark, sf_dir, found):
    """Lenient scores of joint mark-up with a row ALL."""
    test = parts(spark, sf_dir)[2]
    gold = test.select("doc_id", F.inline("spans"))
    return evaluate.prf(evaluate.with_summary(evaluate.score_lenient(found, gold, alternates(gold), test.select("doc_id", "toks"), FUNCTIONAL)))


def alternates(gold):
    """Organizations without their last word count too, where they have more than one."""
    return gold.filter("field = 'ORGANIZATION' and len > 1").select("doc_id", "field", "start", "len", F.col("start").alias("alt_start"), (F.col("len") - 1).alias("alt_len"))


def q42_joint_markup(spark, sf_dir):
    """Joint mark-up of the test part with both feature sets, by the lenient scorer."""
    rows = [lenient(spark, sf_dir, x).withColumn("features", F.lit(f)) for f, x in zip(("base", "clust"), both_found(spark, sf_dir, joint=True), strict=True)]
    return rows[0].unionByName(rows[1])


def q64_refinements(spark, sf_dir):
    """Joint mark-up with cluster features as found, without stopwords, and with one sense in a note besides."""
    test = parts(spark, sf_dir)[2].select("doc_id", "toks")
    found = found_spans(spark, sf_dir, "clust", joint=True)
    kept = evaluate.drop_stopword_spans(found, test, _stopwords(spark, sf_dir))
    steps = (("as found", found), ("without stopwords", kept), ("one sense", evaluate.propagate(kept, test)))
    rows = [lenient(spark, sf_dir, x).withColumn("step", F.lit(k)) for k, x in steps]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


def q65_single_and_joint(spark, sf_dir):
    """Exact scores in the test part, each field by itself and all at once, with base features."""
    gold = parts(spark, sf_dir)[2].select("doc_id", F.inline("spans"))
    ids = gold.select("doc_id").distinct()
    single = found_spans(spark, sf_dir).join(ids, "doc_id", "left_semi")
    rows = [evaluate.prf(evaluate.with_summary(evaluate.score_exact(x, gold))).withColumn("mode", F.lit(k)) for k, x in (("single", single), ("joint", found_spans(spark, sf_dir, joint=True)))]
    return rows[0].unionByName(rows[1])


def q43_sample_detectors(spark, sf_dir):
    return extractor.sample_detectors(learned(spark, sf_dir)[0])


def q66_cluster_detectors(spark, sf_dir):
    """The strongest detectors that use a cluster."""
    model = learned(spark, sf_dir, "clust")[0]
    return extractor.sample_detectors(model.filter(F.exists(F.concat("left", "right"), lambda e: e.rlike("^<C[0-9]+>$"))))


def q67_cluster_listing(spark, sf_dir):
    """The most frequent members of the clusters in those detectors."""
    used = q66_cluster_detectors(spark, sf_dir).select(F.explode(F.regexp_extract_all("detector", F.lit("<C([0-9]+)>"), F.lit(1))).alias("c")).select(F.col("c").cast("int").alias("cluster")).distinct()
    vocab = clustering.clustering_terms(tokenize(cluster_corpus(spark, sf_dir))).select(F.explode("terms").alias("term")).groupBy("term").agg(F.count("*").alias("n"))
    return clustering.top_members(term_clusters(spark, sf_dir).join(F.broadcast(used), "cluster"), vocab)


def q68_confusion_learned(spark, sf_dir):
    """Fields that joint mark-up takes for others."""
    return evaluate.confusion(found_spans(spark, sf_dir, joint=True), parts(spark, sf_dir)[2].select("doc_id", F.inline("spans")))


def q69_model_stats(spark, sf_dir):
    """Detectors of both feature sets by list, with the kinds of their elements."""
    rows = [evaluate.model_stats(learned(spark, sf_dir, f)[0]).withColumn("features", F.lit(f)) for f in ("base", "clust")]
    return rows[0].unionByName(rows[1])


def q70_detector_support(spark, sf_dir):
    """True and false starts that each fixed detector matches, in all notes."""
    found = None
    for k, d in enumerate(DETECTORS):
        rows = _detected(spark, sf_dir, [d]).withColumn("detector", F.lit(k))
        found = rows if found is None else found.unionByName(rows)
    return evaluate.detector_support(found, _gaps(spark, sf_dir))


def q71_corpus_stats(spark, sf_dir):
    """Documents, words and instances of each part."""
    data = merged(extractor.annotated(tokenize(ledger.notes(spark, sf_dir)), ledger.gold(spark, sf_dir)), ledger.split(spark, sf_dir), "doc_id")
    return evaluate.corpus_stats(data)


def q44_two_lists(spark, sf_dir):
    """The plain lists only; they don't depend on the starred ones."""
    return _scores(spark, sf_dir, "base", starred=False)


def _stopwords(spark, sf_dir, n=30):
    """The most frequent letter-only tokens of the notes."""
    toks = exploded(tokenize(ledger.notes(spark, sf_dir))).withColumn("lang", F.lit("notes"))
    return [r.norm for r in evaluate.stopwords(toks, n).collect()]


def q33_one_sense(spark, sf_dir):
    """Instances before and after propagation, by field, from all but the repeated mentions."""
    toks = tokenize(ledger.notes(spark, sf_dir))
    first = ledger.gold(spark, sf_dir).filter(F.col("start") < 14)
    preds = first.select("doc_id", "field", "start", "len", F.lit(1.0).alias("conf"))
    both = [preds.withColumn("step", F.lit("before")), evaluate.propagate(preds, toks).withColumn("step", F.lit("after"))]
    return both[0].unionByName(both[1]).groupBy("step", "field").agg(F.count("*").alias("n"))


def q32_stopword_filter(spark, sf_dir):
    """Predictions moved one token to the left, without those that are stopwords of the corpus only."""
    preds = _fixed(spark, sf_dir).filter("start > 0").withColumn("start", F.col("start") - 1).withColumn("len", F.lit(1))
    return evaluate.drop_stopword_spans(preds, tokenize(ledger.notes(spark, sf_dir)), _stopwords(spark, sf_dir)).groupBy("field").agg(F.count("*").alias("n"))


def q50_cube_lang_source(spark, sf_dir):
    d = docs(spark, sf_dir, "lang", "source")
    return d.cube("lang", "source").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"))


def q51_session_windows(spark, sf_dir):
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id", "ts")
    s = e.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("events"))
    return s.groupBy("events").agg(F.count("*").alias("sessions"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """PERSON in the ledger notes: train on one part, extract from all."""
    train, _, _ = parts(spark, sf_dir)
    model = extractor.fit(train, ("PERSON",), PRESETS["ci"])
    lengths = extractor.length_histogram(train.select("doc_id", F.inline("spans")).filter("field = 'PERSON'"))
    return extractor.resolve_overlaps(extractor.predict(tokenize(ledger.notes(spark, sf_dir)), extractor.compacted(model), lengths))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {k: v for k, v in globals().items() if k[:1] == "q" and k[1:3].isdigit()} | {
    "q16_ledger_notes": ledger.notes, "q17_ledger_gold": ledger.gold, "q18_splits": ledger.split,
}

TOK = "toks as (select doc_id, regexp_extract_all(coalesce(text,''), '" + ledger.TOKEN + "') as t from documents), x as (select doc_id, generate_subscripts(t,1) as pos, unnest(t) as tok, lower(unnest(t)) as norm from toks)"
FOLD = "case when regexp_matches(tok, '^\\p{N}+([.,]\\p{N}+)*$') then '*num*' else norm end"
COOC = f"{TOK}, y as (select doc_id, pos, {FOLD} as c from x), pr as (select a.c as a, b.c as b from y a join y b on a.doc_id=b.doc_id and b.pos=a.pos+1), co as (select x, side, y, count(*) as n from (select a as x, 'R' as side, b as y from pr union all select b, 'L', a from pr) group by 1,2,3)"
MI = "select round(((select sum(n*ln(n)) from j) - (select sum(s*ln(s)) from (select sum(n) as s from j group by x)) - (select sum(s*ln(s)) from (select sum(n) as s from j group by y)) + (select sum(n)*ln(sum(n)) from j)) / (select sum(n) from j), 6) as mi"
HASH20 = "(('0x'||substr(md5({}),1,8))::BIGINT % 20)::INT"
WILD = " union all ".join(f"select '{w}' as wildcard, cast(count(*) as bigint) as n from x" + ("" if w == "Any" else f" where regexp_matches(tok, '{p}')") for w, p in wildcards.DEFAULT.items())
GOLD = f"gold as ({ledger.dialect(ledger.GOLD, False)})"
NOTES = f"notes0 as ({ledger.dialect(ledger.NOTES, False)})"
FIXED = f"{GOLD}, fx as (select doc_id, case when doc_id%10=4 and field='PERSON' then 'ORGANIZATION' else field end as field, case when doc_id%10=5 and start>0 then start-1 else start end as start, len, 1.0::double/(1+len+start) as conf from gold where doc_id%10<>3)"
GAPS = f"{GOLD}, {NOTES}, nt as (select doc_id, regexp_extract_all(text, '{ledger.TOKEN}') as t from notes0), ng as (select doc_id, t, unnest(generate_series(0, len(t))) as gap from nt), gp as (select n.doc_id, n.gap, case when gap>1 then lower(t[gap-1]) end as l2, case when gap>0 then lower(t[gap]) end as l1, lower(t[gap+1]) as r1, t[gap+1] as raw, g.doc_id is not null as y from ng n left join (select distinct doc_id, start from gold where field='PERSON') g on g.doc_id=n.doc_id and g.start=n.gap)"
EXACT = f"{FIXED}, p as (select distinct doc_id, field, start, len from fx), g as (select distinct doc_id, field, start, len from gold), sc as (select field, cast(count(*) filter (a and b) as bigint) as tp, cast(count(*) filter (b is null) as bigint) as fp, cast(count(*) filter (a is null) as bigint) as fn from (select coalesce(p.field,g.field) as field, p.doc_id is not null or null as a, g.doc_id is not null or null as b from p full outer join g on p.doc_id=g.doc_id and p.field=g.field and p.start=g.start and p.len=g.len) group by 1)"

#: Which of DETECTORS match a gap.
_HITS = ", ".join(f"(case when {c} then 1 else 0 end) as h{k}" for k, c in enumerate(("l2='mr' and l1='.' and coalesce(regexp_matches(raw, '^\\p{Lu}'), false)", "l1='analyst' and coalesce(regexp_matches(raw, '^\\p{Lu}'), false)", "l1=','", "coalesce(regexp_matches(raw, '^\\p{Lu}'), false)")))
_KIND = f"case when regexp_matches(lower(x), '{ledger.GIVEN_PATTERN}') then 'F' when regexp_matches(lower(x), '{ledger.SURNAME_PATTERN}') then 'L' when regexp_matches(x, '^\\p{{Lu}}$') then 'I' when x='.' then 'P' else 'x' end"
_SHAPE = f"sh as (select doc_id, list_aggregate(list_transform(regexp_extract_all(text, '{ledger.TOKEN}'), lambda x: {_KIND}), 'string_agg', '') as shape from notes0), rn as (select doc_id, regexp_extract_all(shape, '(?:F|IP)*L+') as runs, string_split(regexp_replace(shape, '(?:F|IP)*L+', '#', 'g'), '#') as gaps from sh), ks as (select *, unnest(generate_series(1, len(runs))) as k from rn), found as (select doc_id, cast(list_sum(list_transform(gaps[1:k], lambda x: len(x))) + coalesce(list_sum(list_transform(runs[1:k-1], lambda x: len(x))), 0) as int) as start, cast(len(runs[k]) as int) as len from ks)"
#: Bisection on the binomial sums that a beta distribution with whole parameters has.
_BETA = f"with recursive {EXACT}, c as (select field, cast(floor(tp/100) as bigint) as tp, cast(floor(fp/100) as bigint) as fp, cast(floor(fn/100) as bigint) as fn from sc), q as (select field, 'p_lo' as name, tp+1 as a, tp+fp+1 as n, 0.025::double as q from c union all select field, 'p_hi', tp+1, tp+fp+1, 0.975::double from c union all select field, 'r_lo', tp+1, tp+fn+1, 0.025::double from c union all select field, 'r_hi', tp+1, tp+fn+1, 0.975::double from c), js as (select q.*, unnest(generate_series(a, n)) as j from q), cf as (select field, name, a, n, q, list(j order by j) as js, list(lgamma(n+1)-lgamma(j+1)-lgamma(n-j+1) order by j) as lc from js group by 1,2,3,4,5), b as (select field, name, q, n, js, lc, 0.0::double as lo, 1.0::double as hi, 0 as step from cf union all select field, name, q, n, js, lc, case when v<q then (lo+hi)/2 else lo end, case when v<q then hi else (lo+hi)/2 end, step+1 from (select *, list_sum(list_transform(list_zip(js, lc), lambda z: exp(z[2] + z[1]*ln((lo+hi)/2) + (n-z[1])*ln(1-(lo+hi)/2)))) as v from b where step<45)) select field, " + ", ".join(f"round(max(case when name='{x}' then (lo+hi)/2 end), 6) as {x}" for x in ("p_lo", "p_hi", "r_lo", "r_hi")) + " from b where step=45 group by field"

ORACLE: dict[str, str] = {
    "q01_token_counts": f"with {TOK} select count(*) as tokens, count(distinct tok) as types, count(distinct norm) as norms from x",
    "q02_vocab_top": f"with {TOK} select {FOLD} as term, count(*) as n from x group by 1 order by n desc, term limit 100",
    "q03_vocab_coverage": f"with {TOK} select n, count(*) as types, cast(n*count(*) as bigint) as tokens from (select norm, count(*) as n from x group by 1) group by n",
    "q04_wildcard_profile": f"with {TOK} {WILD}",
    "q05_fold_numeric": f"with {TOK} select {FOLD} as term, count(*) as n from x group by 1",
    "q06_neighbor_left_right": f"with {COOC} select x, side, cast(sum(n) as bigint) as n, count(*) as distinct_neighbours from co group by 1,2",
    "q07_entropy_terms": f"with {TOK}, c as (select {FOLD} as term, count(*) as n from x group by 1) select round(ln(sum(n)) - sum(n*ln(n))/sum(n), 6) as entropy from c",
    "q08_mi_raw": f"with {COOC}, j as (select x, side||y as y, n from co) {MI}",
    "q09_mi_hash_partition": f"with {COOC}, j as (select {HASH20.format('x')} as x, {HASH20.format('side||y')} as y, sum(n) as n from co group by 1,2) {MI}",
    "q12_top_members": f"with {TOK}, c as (select {FOLD} as term, count(*) as n from x group by 1), r as (select {HASH20.format('term')} as cluster, term, row_number() over (partition by {HASH20.format('term')} order by n desc, term) as k from c) select cluster, string_agg(term, ' ' order by k) as members from r where k<=4 group by 1",
    "q15_planted_spans": " union all ".join(f"select '{n}' as field, cast(sum(len(regexp_extract_all(coalesce(text,''), '{p}'))) as bigint) as n from documents" for n, p in PLANTED.items()),
    "q16_ledger_notes": ledger.dialect(ledger.NOTES, False),
    "q17_ledger_gold": ledger.dialect(ledger.GOLD, False),
    "q18_splits": ledger.dialect(ledger.SPLIT, False),
    "q19_boundary_labels": f"with {GAPS} select y, count(*) as gaps, cast(sum(case when l1 is null then 1 else 0 end) as bigint) as at_start, cast(sum(case when r1 is null then 1 else 0 end) as bigint) as at_end from gp group by y",
    "q20_length_histogram": f"with {GOLD} select field, len, n, round(n / sum(n) over (partition by field), 9) as prob from (select field, len, count(*) as n from gold group by 1,2)",
    "q21_detector_match": f"with {GAPS} select y, count(*) as n from gp where l2='mr' and l1='.' and regexp_matches(raw, '^\\p{{Lu}}') group by y",
    "q22_boundary_strength": f"with {GAPS}, z as (select y, {_HITS} from gp) select y, (h0*1.5 + h1*0.75 + h2*0.25 + h3*0.5)::double as strength, count(*) as n from z group by 1,2",
    "q70_detector_support": f"with {GAPS}, z as (select y, {_HITS} from gp), u as (" + " union all ".join(f"select {k} as detector, y from z where h{k}=1" for k in range(4)) + ") select detector, cast(count(*) filter (y) as bigint) as true_gaps, cast(count(*) filter (not y) as bigint) as false_gaps from u group by 1",
    "q61_quench_local_optimum": "select * from (values ('X', 0), ('L', 0), ('R', 0)) as v(side, improving)",
    "q71_corpus_stats": f"with {GOLD}, {NOTES}, sp as ({ledger.dialect(ledger.SPLIT, False)}), w as (select sp.part, count(*) as documents, cast(sum(len(regexp_extract_all(text, '{ledger.TOKEN}'))) as bigint) as words from notes0 join sp on sp.doc_id=notes0.doc_id group by 1), i as (select sp.part, field, count(*) as instances from gold join sp on sp.doc_id=gold.doc_id group by 1,2) select w.part, field, documents, words, instances from w join i on i.part=w.part",
    "q34_name_sequence_probe": f"with {GOLD}, {NOTES}, {_SHAPE}, g as (select doc_id, start, len from gold where field='PERSON') select 'PERSON' as field, cast(count(*) filter (p.doc_id is not null and g.doc_id is not null) as bigint) as tp, cast(count(*) filter (g.doc_id is null) as bigint) as fp, cast(count(*) filter (p.doc_id is null) as bigint) as fn from found p full outer join g on p.doc_id=g.doc_id and p.start=g.start and p.len=g.len",
    "q39_beta_interval": _BETA,
    "q32_stopword_filter": f"with {FIXED}, {NOTES}, nt as (select doc_id, regexp_extract_all(text, '{ledger.TOKEN}') as t from notes0), sw as (select lower(tok) as w from (select unnest(t) as tok from nt) where regexp_matches(lower(tok), '^\\p{{L}}+$') group by 1 order by count(*) desc, w limit 30) select field, count(*) as n from fx join nt on nt.doc_id=fx.doc_id where start>0 and lower(t[start]) not in (select w from sw) group by 1",
    "q33_one_sense": f"with {GOLD}, {NOTES}, nt as (select doc_id, regexp_extract_all(text, '{ledger.TOKEN}') as t from notes0), p as (select doc_id, field, start, len from gold where start<14), i as (select p.doc_id, t[start+1:start+len] as surface, max(field) as field from p join nt on nt.doc_id=p.doc_id where field in ('PERSON','ORGANIZATION') group by 1,2), sp as (select i.*, len(surface) as n, unnest(generate_series(0, len(t)-len(surface)) ) as spot from i join nt on nt.doc_id=i.doc_id), hit as (select sp.* from sp join nt on nt.doc_id=sp.doc_id where t[spot+1:spot+n]=surface and not exists (select 1 from p where p.doc_id=sp.doc_id and p.start<sp.spot+sp.n and sp.spot<p.start+p.len)) select step, field, count(*) as n from (select 'before' as step, field from p union all select 'after', field from p union all select 'after', field from hit) group by 1,2",
    "q23_first_round_scores": f"with {GAPS}, b as (select count(*)::double as b from gp), s as (select l1, sum(case when y then 1 else 0 end)::double as np, sum(case when y then 0 else 1 end)::double as nn from gp where l1 is not null group by 1) select l1 as element, round(sqrt(np/b)-sqrt(nn/b),6) as score, round(0.5*ln((np/b+0.5/b)/(nn/b+0.5/b)),6) as conf from s, b where np>0",
    "q29_overlap_one_shot": f"with {FIXED} select field, count(*) as n from fx a where not exists (select 1 from fx o where o.doc_id=a.doc_id and a.start<o.start+o.len and o.start<a.start+a.len and (o.conf, o.len, -o.start, o.field) > (a.conf, a.len, -a.start, a.field)) group by 1",
    "q35_exact_score": f"with {EXACT} select field, tp, fp, fn, round(coalesce(tp/nullif(tp+fp,0),0),9) as p, round(coalesce(tp/nullif(tp+fn,0),0),9) as r, round(case when tp>0 then 2*tp/(2*tp+fp+fn) else 0 end,9) as f1 from sc",
    "q37_rollup_all": f"with {EXACT} select coalesce(field,'ALL') as field, cast(sum(tp) as bigint) as tp, cast(sum(fp) as bigint) as fp, cast(sum(fn) as bigint) as fn from sc group by rollup(field)",
    "q38_confusion": f"with {FIXED} select g.field as gold, p.field as predicted, count(*) as n from fx p join gold g on p.doc_id=g.doc_id and p.start<g.start+g.len and g.start<p.start+p.len group by 1,2",
    "q50_cube_lang_source": "select lang, source, count(*) as n, cast(sum(length(text)) as bigint) as chars from documents group by cube(lang, source)",
    "q51_session_windows": "with e as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 6 hour then 0 else 1 end as new from events), s as (select user_id, sum(new) over (partition by user_id order by ts rows unbounded preceding) as k from e) select events, count(*) as sessions from (select user_id, k, count(*) as events from s group by 1,2) group by 1",
}
