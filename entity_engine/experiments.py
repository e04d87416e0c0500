"""Further registered queries: forms of the objective, fixed-detector checks, ablations, baselines, pages and streams."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as W
from .functions.tokens import fold_numeric, tokenize, tokens_of
from .operators import asof, baselines, bootstrap, clustering, distributed, evaluate, extractor, pairing
from .operators.boosting import PRESETS, BoostConfig, Learner, TokenSpace, confidence
from .plans import ledger, store
from .plans.joins import merged
from .plans.lineage import folder
from .shipping import ship
from .sources import markup, pages
from .streaming import entities

FUNCTIONAL = ["of", "on", "in", ","]
K_TAIL, TOP_TAIL = 8, 200


def q10_mi_probability_form(spark, sf_dir):
    """The objective from probabilities; its oracle uses counts."""
    co = W.cooc(spark, sf_dir)
    by_x, by_y = co.groupBy("x").agg(F.sum("n").alias("nx")), co.groupBy("side", "y").agg(F.sum("n").alias("ny"))
    total = F.broadcast(co.agg(F.sum("n").alias("t")))
    p = co.join(by_x, "x").join(by_y, ["side", "y"]).join(total)
    return p.agg(F.round(F.sum(F.col("n") / F.col("t") * F.ln(F.col("n").cast("double") * F.col("t") / (F.col("nx").cast("double") * F.col("ny")))), 6).alias("mi"))


def q11_tail_assignment(spark, sf_dir):
    """Cluster of each term outside a core whose clusters are hashed."""
    terms = clustering.clustering_terms(tokenize(W.docs(spark, sf_dir)))
    vocab = clustering.vocabulary(terms.select(F.explode("terms").alias("cnorm")), TOP_TAIL)
    co = clustering.neighbour_counts(terms, None, vocab)
    core = vocab.select(F.lit("X").alias("side"), F.col("term").alias("symbol"), clustering.hash_partition(F.col("term"), K_TAIL).alias("cluster"))
    for side in "LR":
        core = core.unionByName(vocab.select(F.lit(side).alias("side"), F.col("term").alias("symbol"), clustering.hash_partition(F.concat(F.lit(side), "term"), K_TAIL).alias("cluster")))
    rest = co.join(F.broadcast(vocab.select(F.col("term").alias("x"))), "x", "left_anti")
    return clustering.assign_tail(rest, core, co, K_TAIL).groupBy("cluster").agg(F.count("*").alias("terms"))


def _in_one_task(spark, sf_dir, fn: Callable[[TokenSpace, list], pd.DataFrame], schema: str, clusters: int = 0) -> DataFrame:
    """Apply ``fn`` to the training notes in one row, as training does; clusters: hashed ones of all terms."""
    ship(spark)
    train = W.parts(spark, sf_dir)[0].select("doc_id", "toks", "spans")
    if clusters:
        train = train.withColumn("marks", F.transform("toks", lambda t: clustering.hash_partition(fold_numeric(t), clusters)))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values("doc_id")
        if len(rows):
            space = TokenSpace([list(t) for t in rows.toks], marks=[list(m) for m in rows.marks] if "marks" in rows else None)
            yield fn(space, [[(x["field"], x["start"], x["len"]) for x in own] for own in rows.spans])

    return train.coalesce(1).mapInPandas(run, schema)


def q24_reweight_once(spark, sf_dir):
    """Weights of the training notes after one round with the fixed detector [analyst][<Cap>]."""

    def fn(space: TokenSpace, spans: list) -> pd.DataFrame:
        y = extractor._marks(space, spans, "PERSON", False)[space.gaps]
        learner = Learner(space, y, BoostConfig(), list(space.masks))
        rows = space.found(("analyst",), ("<Cap>",), extractor.gap_index(space))
        true = learner.w[rows][y[rows]].sum()
        learner.reweight(rows, confidence(true, learner.w[rows].sum() - true, 1 / (2 * len(y))))
        frame = pd.DataFrame({"y": y, "matched": False, "w": learner.w})
        frame.loc[rows, "matched"] = True
        out = frame.groupby(["y", "matched"]).agg(n=("w", "size"), share=("w", "sum")).reset_index()
        return out.assign(share=out.share.round(9))

    return _in_one_task(spark, sf_dir, fn, "y boolean, matched boolean, n long, share double")


def q25_wildcard_prefilter(spark, sf_dir):
    """Wildcards that stay for PERSON: they test true ten times or more within three tokens of a start; clusters are hashed."""

    def fn(space: TokenSpace, spans: list) -> pd.DataFrame:
        y = extractor._marks(space, spans, "PERSON", False)[space.gaps]
        return pd.DataFrame({"wildcard": extractor.prune_wildcards(space, y, 3, 10)})

    return _in_one_task(spark, sf_dir, fn, "wildcard string", clusters=200)


def _boundaries(spark, sf_dir):
    """Starts, ends and both starred kinds from gold, thinned by the key, with strengths by rule."""
    g = ledger.gold(spark, sf_dir)
    end = F.col("start") + F.col("len")
    made = [(F.col("start"), 7, 2, 1), (end, 5, 1, 2), (F.col("start"), 3, 0, 3), (end, 4, 3, 4)]
    return [g.filter(F.pmod("doc_id", F.lit(m)) != r).select("doc_id", "field", gap.alias("gap"), (F.lit(1.0) / (k + gap)).alias("strength")) for gap, m, r, k in made]


def _pairs(spark, sf_dir, starred):
    s, e, s2, e2 = _boundaries(spark, sf_dir)
    found = pairing.pair_boundaries(s, e, extractor.length_histogram(ledger.gold(spark, sf_dir)), *((s2, e2) if starred else ()))
    return found.groupBy("field", "len").agg(F.count("*").alias("n"), F.round(F.sum("conf"), 4).alias("conf"))


def q26_pairing_plain(spark, sf_dir):
    return _pairs(spark, sf_dir, False)


def q27_pairing_starred(spark, sf_dir):
    return _pairs(spark, sf_dir, True)


def q28_span_confidence(spark, sf_dir):
    """Every span of the starred pairing with the product of its three confidences."""
    s, e, s2, e2 = _boundaries(spark, sf_dir)
    found = pairing.pair_boundaries(s, e, extractor.length_histogram(ledger.gold(spark, sf_dir)), s2, e2)
    return found.select("doc_id", "field", "start", "len", F.round("conf", 9).alias("conf"))


def q81_pairing_forms(spark, sf_dir):
    """Spans that the narrow pass and the joins don't both give, for a small learned model."""
    train, _, test = W.parts(spark, sf_dir)
    model, lengths, _ = W.learned(spark, sf_dir, preset="ci", fields=("MONEY", "PERCENT"))
    ready = extractor.compacted(model)
    found = extractor.detect(test, ready)
    of = lambda kind: found.filter(F.col("list") == kind)
    cells = ["doc_id", "field", "start", "len", F.round("conf", 9).alias("conf")]
    joined = pairing.pair_boundaries(of("init"), of("term"), lengths, of("init_star"), of("term_star")).select(*cells)
    narrow = extractor.predict(test, ready, lengths).select(*cells)
    return narrow.exceptAll(joined).unionByName(joined.exceptAll(narrow)).agg(F.count("*").alias("different"))


#: A model of single characters at the first and last places of the instances, by how many instances have them; the same on both engines.
COUNTED_MODEL = "select field, 'init' as list, ascii(substr(surface, 1, 1)) as round, ln(1 + count(*)) as conf from gold group by 1, 3 union all select field, 'term', ascii(substr(surface, length(surface), 1)), ln(1 + count(*)) from gold group by 1, 3"


def q31_normalized_weights(spark, sf_dir):
    g = ledger.gold(spark, sf_dir)
    sides = (("init", F.substring("surface", 1, 1)), ("term", F.substring("surface", -1, 1)))
    m = g.select("field", F.inline(F.array(*[F.struct(F.lit(k).alias("list"), F.ascii(c).alias("round")) for k, c in sides])))
    m = m.groupBy("field", "list", "round").agg(F.ln(1 + F.count("*")).alias("conf"))
    return extractor.normalize_weights(m).withColumn("conf", F.round("conf", 9))


def q36_lenient_score(spark, sf_dir):
    g, toks = ledger.gold(spark, sf_dir), tokenize(ledger.notes(spark, sf_dir))
    alternates = g.filter("field = 'ORGANIZATION' and len > 1").select("doc_id", "field", "start", "len", F.col("start").alias("alt_start"), (F.col("len") - 1).alias("alt_len"))
    s = evaluate.score_lenient(W._fixed(spark, sf_dir), g, alternates, toks, FUNCTIONAL)
    return s.select("field", *[F.col(c).cast("long").alias(c) for c in ("tp", "fp", "fn")])


def q47_language_mi(spark, sf_dir):
    """Mutual information of terms and neighbours within each language."""
    d = W.docs(spark, sf_dir, "lang")
    co = clustering.neighbour_counts(d.select("lang", F.transform(tokens_of(F.col("text")), lambda t: fold_numeric(t)).alias("terms")), keys=("lang",))
    f = lambda by: co.groupBy("lang", *by).agg(F.sum("n").alias("n")).groupBy("lang").agg(F.sum(clustering.nlogn(F.col("n"))).alias("f"))
    sizes = co.groupBy("lang").agg(F.sum("n").alias("n"))
    parts = f(["x", "side", "y"]).select("lang", "f").unionByName(f(["x"]).select("lang", (-F.col("f")).alias("f"))).unionByName(f(["side", "y"]).select("lang", (-F.col("f")).alias("f")))
    sums = parts.groupBy("lang").agg(F.sum("f").alias("f"))
    same = F.col("a.lang").eqNullSafe(F.col("b.lang"))
    return sums.alias("a").join(sizes.alias("b"), same).select("b.lang", F.round((F.col("f") + clustering.nlogn(F.col("n"))) / F.col("n"), 6).alias("mi"))


def q48_page_text(spark, sf_dir):
    p = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "html")
    text = pages.visible_text(F.col("html"))
    return p.select("page_id", F.length(text).alias("chars"), F.md5(text).alias("digest"))


def q49_page_field_spans(spark, sf_dir):
    p = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "html")
    return pages.field_spans(p)


def _first(df: DataFrame, n: int) -> DataFrame:
    """The ids of the n rows with the least hashes."""
    return df.select("doc_id").orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(n)


def _run(train: DataFrame, test: DataFrame, fields: tuple[str, ...], cfg: BoostConfig, starred: bool = True, clusters: dict | None = None, words: dict | None = None) -> DataFrame:
    """Exact counts by field of a model trained on one annotated set and applied to another."""
    model = extractor.compacted(extractor.fit(train, fields, cfg, starred, clusters, words=words))
    spans = train.select("doc_id", F.inline("spans")).filter(F.col("field").isin(*fields))
    found = extractor.resolve_overlaps(extractor.predict(test, model, extractor.length_histogram(spans), starred, clusters, words))
    return evaluate.score_exact(found, test.select("doc_id", F.inline("spans")).filter(F.col("field").isin(*fields)))


def q52_page_fields(spark, sf_dir):
    """Title and heading of pages by learned boundaries; 40 pages train, all others test.

    Weights begin balanced: what stands before a heading stands behind it too, but for a fourth token.
    """
    p = spark.read.parquet(f"{sf_dir}/pages.parquet").select(F.col("page_id").alias("doc_id"), "html", "page_id")
    data = extractor.annotated(tokenize(p, text_col="html"), pages.field_spans(p))
    ids = _first(p, 40)
    return evaluate.prf(_run(data.join(ids, "doc_id", "left_semi"), data.join(ids, "doc_id", "left_anti"), tuple(pages.FIELDS), BoostConfig(rounds=40, lookahead=3, balanced=True)))


def _annotated(spark, sf_dir):
    return extractor.annotated(tokenize(ledger.notes(spark, sf_dir)), ledger.gold(spark, sf_dir))


def _by_era(spark, sf_dir):
    era = F.when(F.year("o_orderdate") < 1999, "same").otherwise("later")
    return merged(_annotated(spark, sf_dir), ledger.notes(spark, sf_dir).select("doc_id", era.alias("era")), "doc_id")


def q45_drift(spark, sf_dir):
    """Trained on 318 notes before 1999: scores on all other notes of that time and on all of later years."""
    data = _by_era(spark, sf_dir)
    same, out = data.filter("era = 'same'"), None
    ids = _first(same, 318)
    for name, test in (("same", same.join(ids, "doc_id", "left_anti")), ("later", data.filter("era = 'later'"))):
        s = evaluate.prf(_run(same.join(ids, "doc_id", "left_semi"), test, ("PERSON", "DATE"), PRESETS["long"])).withColumn("era", F.lit(name))
        out = s if out is None else out.unionByName(s)
    return out


def q46_table_noise(spark, sf_dir):
    """PERCENT where notes end in an unlabeled table of percents, with the table's predictions and without."""
    both = W.parts(spark, sf_dir)[1]
    block = F.array(*[F.lit(x) for x in ("|", "4", "%", "|", "9", "percent", "|")])
    test = both.withColumn("toks", F.concat("toks", block))
    model, lengths, _ = W.learned(spark, sf_dir)
    one = F.col("field") == "PERCENT"
    found = store.frame(spark, f"table {sf_dir}", lambda: extractor.resolve_overlaps(extractor.predict(test, extractor.compacted(model.filter(one)), lengths.filter(one))))
    gold = both.select("doc_id", F.inline("spans")).filter("field = 'PERCENT'")
    outside = found.join(test.select("doc_id", F.array_position("toks", "|").alias("at")), "doc_id").filter("start < at - 1").drop("at")
    rows = [evaluate.prf(evaluate.score_exact(x, gold)).withColumn("table", F.lit(k)) for k, x in (("kept", found), ("excluded", outside))]
    return rows[0].unionByName(rows[1])


def q53_scarce_field(spark, sf_dir):
    """TIME and PERSON by the number of training notes, with the instances that these hold."""
    train, others, test = W.parts(spark, sf_dir)
    more, out = train.unionByName(others.filter("part = 'valid'")), None
    for n in (106, 318, 954):
        some = more.join(_first(more, n), "doc_id", "left_semi")
        held = some.select(F.inline("spans")).groupBy("field").agg(F.count("*").alias("instances"))
        s = evaluate.prf(_run(some, test, ("TIME", "PERSON"), PRESETS["long"])).join(held, "field").withColumn("notes", F.lit(n))
        out = s if out is None else out.unionByName(s)
    return out


def q54_stumps(spark, sf_dir):
    """Detectors of at most one element, instead of grown ones."""
    train, others, _ = W.parts(spark, sf_dir)
    return evaluate.prf(evaluate.with_summary(_run(train, others, ledger.FIELDS, BoostConfig(rounds=500, lookahead=1, max_len=1))))


def q55_gazetteer(spark, sf_dir):
    """Lookup of the strings of the training spans, without learning."""
    train, others, _ = W.parts(spark, sf_dir)
    return evaluate.prf(evaluate.with_summary(evaluate.score_exact(evaluate.gazetteer_lookup(others, train), others.select("doc_id", F.inline("spans")))))


def q72_cluster_ablations(spark, sf_dir):
    """Cluster features as they are, from numbers that aren't folded, and of core terms only; without them for comparison."""
    train, _, test = W.parts(spark, sf_dir)
    fields, out = ("PERSON", "MONEY", "DATE"), None
    small = clustering.AnnealConfig(kx=100, ky=100, sweeps=2.0, restarts=1)
    for name, options in (("none", None), ("folded, with tail", {}), ("not folded", {"fold": False, "cfg": small}), ("no tail", {"tail": False})):
        seen, scored, clusters = train, test, None
        if options is not None:
            terms = W.in_notes(spark, sf_dir, W.term_clusters(spark, sf_dir, **options))
            seen, clusters = W.with_clusters(train, terms)
            if clusters is None:  # too many for a table: the tokens have them, in both parts
                scored, _ = W.with_clusters(test, terms)
        s = evaluate.prf(_run(seen, scored, fields, PRESETS["long"], clusters=clusters)).withColumn("clusters", F.lit(name))
        out = s if out is None else out.unionByName(s)
    return out


def _name_classes(spark, sf_dir):
    """(term, class): the known kinds of the notes' made-up names."""
    kind = lambda p, c: F.when(F.col("term").rlike(p), c)
    ends = {"given": ledger.GIVEN, "surname": ledger.SURNAMES, "firm": ledger.FIRMS, "place": ledger.PLACES}
    terms = tokenize(ledger.notes(spark, sf_dir)).select(F.explode("toks").alias("t")).select(F.lower("t").alias("term")).distinct()
    return terms.withColumn("class", F.coalesce(*[kind(f"^[a-z]{{2}}({'|'.join(e)})$", c) for c, e in ends.items()])).filter("class is not null")


def q73_cluster_sweep(spark, sf_dir):
    """Objective and agreement with the known kinds of names by the number of clusters, of the thousand most frequent terms."""
    terms = clustering.clustering_terms(tokenize(ledger.notes(spark, sf_dir)))
    known, out = _name_classes(spark, sf_dir), None
    for k in (20, 50, 100, 200):
        core, _, scores = clustering.cocluster(terms, 1000, clustering.AnnealConfig(kx=k, ky=k, restarts=1), tail=False)
        s = evaluate.cluster_agreement(core.filter("side = 'X'").select(F.col("symbol").alias("term"), "cluster"), known).crossJoin(F.broadcast(scores.select("mi"))).withColumn("k", F.lit(k))
        out = s if out is None else out.unionByName(s)
    return out


def q74_cluster_agreement(spark, sf_dir):
    """Purity and normalised mutual information of the learned clusters with the known kinds of names."""
    return evaluate.cluster_agreement(W.term_clusters(spark, sf_dir), _name_classes(spark, sf_dir))


def q75_agreement_hashed(spark, sf_dir):
    """The same measures for hashed clusters."""
    known = _name_classes(spark, sf_dir)
    s = evaluate.cluster_agreement(known.select("term", clustering.hash_partition(F.col("term"), 20).alias("cluster")), known)
    return s.select(F.round("purity", 6).alias("purity"), F.round("nmi", 6).alias("nmi"))


def q76_gazetteer_wildcards(spark, sf_dir):
    """Base features with hand-made lists as wildcards: honorifics, first names, regions and nations."""
    train, _, test = W.parts(spark, sf_dir)
    lower = lambda t, c: {r[0] for r in spark.read.parquet(f"{sf_dir}/{t}.parquet").select(F.explode(tokens_of(F.lower(c)))).distinct().collect()}
    given = {f"{a}{v}{e}".lower() for a in ledger.CONSONANTS[2:10] for v in "aeio" for e in ledger.GIVEN}
    words = {"Honorific": {"mr", "dr", "chairman", "analyst"}, "Given": given, "Place": lower("region", "r_name") | lower("nation", "n_name")}
    out = None
    for name, own in (("base", None), ("with lists", words)):
        s = evaluate.prf(_run(train, test, ("PERSON", "ORGANIZATION", "LOCATION"), PRESETS["long"], words=own)).withColumn("features", F.lit(name))
        out = s if out is None else out.unionByName(s)
    return out


def q77_token_offsets(spark, sf_dir):
    """Tokens of the documents, and how many of them stand where their offsets say."""
    d = W.docs(spark, sf_dir)
    each = tokenize(d, keep_offsets=True).join(d, "doc_id").select("text", F.explode(F.arrays_zip("toks", "begs")).alias("x"))
    right = F.expr("substring(text, x.begs + 1, length(x.toks)) = x.toks")
    return each.agg(F.count("*").alias("tokens"), F.sum(right.cast("long")).alias("in_place"))


def q78_model_round_trip(spark, sf_dir):
    """Detectors of the stored model that differ from those trained anew with the same setting, by field."""
    train, _, _ = W.parts(spark, sf_dir)
    model, _, _ = W.learned(spark, sf_dir, preset="ci", fields=("MONEY", "PERCENT"))
    again = extractor.fit(train, ("MONEY", "PERCENT"), PRESETS["ci"])
    n = model.groupBy("field").agg(F.count("*").alias("detectors"))
    gone = model.exceptAll(again.select(*model.columns)).groupBy("field").agg(F.count("*").alias("different"))
    return n.join(gone, "field", "left").fillna(0)


def q79_markup(spark, sf_dir):
    """The notes with the tags of their instances."""
    marked = markup.render(tokenize(ledger.notes(spark, sf_dir)), ledger.gold(spark, sf_dir))
    return marked.select("doc_id", F.length("markup").alias("chars"), F.md5("markup").alias("digest"))


def q80_contamination_guard(spark, sf_dir, n=8):
    """Documents that share a run of eight tokens with a benchmark item, and the items."""
    b = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select(F.col("item_id").alias("doc_id"), "text")
    last = F.size("toks") - n
    runs = lambda d: tokenize(d).filter(last >= 0).select("doc_id", F.explode(F.transform(F.sequence(F.lit(0), last), lambda i: F.md5(evaluate.folded(F.slice("toks", i + 1, n))))).alias("run")).distinct()
    items = runs(b).withColumnRenamed("doc_id", "item_id")
    return runs(W.docs(spark, sf_dir)).join(items, "run").select("doc_id", "item_id").distinct()


def q56_cluster_baselines(spark, sf_dir):
    """Objective of annealing, of alternating reassignment and of greedy merging on one core (greedy merging keeps plain contexts)."""
    cfg = clustering.AnnealConfig(kx=20, ky=20)
    terms = clustering.clustering_terms(tokenize(ledger.notes(spark, sf_dir)))
    vocab = clustering.vocabulary(terms.select(F.explode("terms").alias("cnorm")), 300)
    co = clustering.neighbour_counts(terms, vocab, vocab).persist()
    _, steps = baselines.alternate_kl(co, cfg.kx, cfg.ky)
    merged = co.join(F.broadcast(baselines.agglomerate(co, cfg.kx)), "x")
    out = steps.select(F.concat(F.lit("alternating, step "), "step").alias("method"), "mi")
    out = out.unionByName(clustering.mutual_information(merged, ["cluster"], ["side", "y"]).select(F.lit("greedy merging").alias("method"), "mi"))
    chains = clustering.cocluster(terms, 300, cfg, tail=False)[2]
    return out.unionByName(chains.agg(F.max("mi").alias("mi")).select(F.lit("annealing").alias("method"), "mi"))


def q57_distributed_growth(spark, sf_dir):
    """Starts of PERSON boosted by aggregations over all notes, four rounds."""
    marks = ledger.gold(spark, sf_dir).filter("field = 'PERSON'").select("doc_id", F.col("start").alias("gap"))
    rows = distributed.train_list(distributed.windows(tokenize(ledger.notes(spark, sf_dir)), marks), BoostConfig(rounds=4, lookahead=1, max_part=3))
    return spark.createDataFrame([(r, list(a), list(b), round(c, 6)) for r, a, b, c in rows], "round int, left array<string>, right array<string>, conf double")


def q58_stream_windows(spark, sf_dir):
    """Events in windows of an hour, counted by a stream over the table's files."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    rows = spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parque[t]").select(F.col("ts").cast("timestamp").alias("ts"), "event_type")
    out = f"{folder(spark)}/stream-{uuid.uuid4().hex}"
    write = lambda df, k: df.write.mode("overwrite").parquet(f"{out}/rows")
    query = entities.counts_in_windows(rows, "event_type", "1 hour").writeStream.outputMode("complete").foreachBatch(write).option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{out}/rows").withColumn("start", F.col("start").cast("timestamp_ntz"))


def q59_asof_events(spark, sf_dir):
    """Each purchase with the last click of its user up to then."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts", "user_id", "event_type")
    kind = lambda k: e.filter(F.col("event_type") == k).drop("event_type")
    return asof.as_of(kind("purchase"), kind("click"), "user_id", "ts", ["event_id"], "event_id").select("event_id", "user_id", "last_event_id")


def q60_bootstrap(spark, sf_dir):
    """PERSON from the strings of six notes: size of the list by round, and the scores of its lookup in all notes."""
    data = _annotated(spark, sf_dir).persist()
    gold = data.select("doc_id", F.inline("spans")).filter("field = 'PERSON'")
    first = data.filter("exists(spans, s -> s.field = 'PERSON')").orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(6)
    seeds = first.select("toks", F.inline("spans")).filter("field = 'PERSON'").select("field", "len", evaluate.folded(F.slice("toks", F.col("start") + 1, F.col("len"))).alias("surface"))
    known, out = bootstrap.self_train(data.select("doc_id", "toks"), seeds, ("PERSON",), BoostConfig(rounds=100, lookahead=1), rounds=2), None
    for k in range(3):
        some = known.filter(F.col("round") <= k)
        s = evaluate.prf(evaluate.score_exact(evaluate.lookup(data, some.drop("round")), gold))
        s = s.withColumn("round", F.lit(k)).withColumn("strings", F.lit(some.count()))
        out = s if out is None else out.unionByName(s)
    return out


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {k: v for k, v in globals().items() if k[:1] == "q" and k[1:3].isdigit()}

_BOUND = "b{k} as (select doc_id, field, {gap} as gap, 1.0::double/({k}+{gap}) as s from gold where doc_id%{m}<>{r})"
_BOUNDS = ", ".join(_BOUND.format(k=k, gap=g, m=m, r=r) for g, m, r, k in (("start", 7, 2, 1), ("(start+len)", 5, 1, 2), ("start", 3, 0, 3), ("(start+len)", 4, 3, 4)))
_LEN = "ln as (select field, len, n / sum(n) over (partition by field) as prob from (select field, len, count(*) as n from gold group by 1,2))"
_PAIR = "select a.doc_id, a.field, a.gap as start, ln.len, a.s*e.s*prob as conf from {a} a join ln on a.field=ln.field join {e} e on e.doc_id=a.doc_id and e.field=a.field and e.gap=a.gap+ln.len"
_PAIRED = "select field, len, count(*) as n, round(sum(conf),4) as conf from ({}) group by 1,2"
_VISIBLE = "html"
for _p, _by in pages.STEPS:
    _VISIBLE = "regexp_replace({}, '{}', '{}', 'g')".format(_VISIBLE, _p.replace("'", "''").replace("\\t", "\t").replace("\\r", "\r").replace("\\n", "\n"), _by.replace("'", "''"))
_VISIBLE = f"trim({_VISIBLE})"
_FUNC = "[" + ",".join(f"'{x}'" for x in FUNCTIONAL) + "]"
_TRIM = "select doc_id, field, start+f-1 as start, len-(f-1)-(l-1) as len from (select *, list_position(m, true) as f, list_position(list_reverse(m), true) as l from (select s.*, list_transform(nt.t[start+1:start+len], lambda x: not list_contains({func}, lower(x))) as m from (select distinct doc_id, field, start, len from {src}) s join nt on nt.doc_id=s.doc_id)) where f>0"
_PAGE = " union all ".join(
    f"select page_id as doc_id, '{f}' as field, len(regexp_extract_all(regexp_extract(html, '(?s)^(.*?<{t}>)', 1), '{ledger.TOKEN}'))::INT as start, len(regexp_extract_all(regexp_extract(html, '(?s)<{t}>(.*?)</{t}>', 1), '{ledger.TOKEN}'))::INT as len from pages" for f, t in pages.FIELDS.items()
)
_F = "(case when {0}>0 then ({0})*ln({0}) else 0 end)"
_TRAIN = f"sp as ({ledger.dialect(ledger.SPLIT, False)}), tg as (select gp.* from gp join sp on sp.doc_id=gp.doc_id where part='train')"
_NEAR = f"{W.NOTES}, nt as (select doc_id, regexp_extract_all(text, '{ledger.TOKEN}') as t from notes0), sp as ({ledger.dialect(ledger.SPLIT, False)}), near as (select unnest(nt.t[greatest(g.start-3,0)+1:g.start+3]) as tok from nt join gold g on g.doc_id=nt.doc_id join sp on sp.doc_id=nt.doc_id where g.field='PERSON' and part='train')"
_CLASS = "case " + " ".join(f"when regexp_matches(term, '^[a-z]{{2}}({'|'.join(e)})$') then '{c}'" for c, e in (("given", ledger.GIVEN), ("surname", ledger.SURNAMES), ("firm", ledger.FIRMS), ("place", ledger.PLACES))) + " end"
_RUNS = "select distinct {id} as {name}, md5(lower(array_to_string(t[i+1:i+8], ' '))) as run from (select {id}, t, unnest(generate_series(0, len(t)-8)) as i from (select {id}, regexp_extract_all(coalesce(text,''), '{token}') as t from {table}) where len(t)>=8)"
_MARKED = "select doc_id, array_to_string(list_transform(generate_series(1, len(t)), lambda i: coalesce(list_filter(s, lambda x: x.start=i-1)[1].a, '') || t[i] || coalesce(list_filter(s, lambda x: x.start+x.len=i)[1].z, '')), ' ') as m from nt join (select doc_id, list({'start': start, 'len': len, 'a': '<' || field || '>', 'z': '</' || field || '>'}) as s from gold group by 1) g using (doc_id)"

ORACLE: dict[str, str] = {
    "q10_mi_probability_form": W.ORACLE["q08_mi_raw"],
    "q11_tail_assignment": f"with {W.COOC}, voc as (select c as term from y group by 1 order by count(*) desc, c limit {TOP_TAIL}), k as (select x, side, y, n, ('0x'||substr(md5(side||y),1,8))::BIGINT % {K_TAIL} as cy from co where y in (select term from voc)), tb as (select ('0x'||substr(md5(x),1,8))::BIGINT % {K_TAIL} as cx, cy, sum(n)::double as nck from k where x in (select term from voc) group by 1,2), sm as (select cx, sum(nck) as nc from tb group by 1), v as (select x, cy, sum(n)::double as v from k where x not in (select term from voc) group by 1,2), e as (select v.x, r.cx, v.v, coalesce(nck,0) as nck, v.cy from v cross join (select unnest(range({K_TAIL})) as cx) r left join tb on tb.cx=r.cx and tb.cy=v.cy), g as (select x, e.cx, sum({_F.format('nck+v')} - {_F.format('nck')}) as g, sum(v) as s from e group by 1,2), h as (select x, g.cx, round(g - ({_F.format('(coalesce(nc,0)+s)')} - {_F.format('coalesce(nc,0)')}), 9) as g from g left join sm on sm.cx=g.cx), w as (select x, cx, row_number() over (partition by x order by g desc, cx) as k from h) select cx::INT as cluster, count(*) as terms from w where k=1 group by 1",
    "q24_reweight_once": f"with {W.GAPS}, {_TRAIN}, s as (select y, coalesce(l1='analyst' and regexp_matches(raw, '^\\p{{Lu}}'), false) as matched, count(*) as n from tg group by 1,2), t as (select sum(n)::double as b, sum(case when matched and y then n else 0 end)::double as p, sum(case when matched and not y then n else 0 end)::double as q from s), j as (select s.*, n/b*(case when not matched then 1 when y then exp(-0.5*ln((p+0.5)/(q+0.5))) else exp(0.5*ln((p+0.5)/(q+0.5))) end) as w from s, t) select y, matched, n, round(w/sum(w) over (), 9) as share from j",
    "q25_wildcard_prefilter": f"with {W.GOLD}, {_NEAR}, x as (select tok, lower(tok) as norm from near) select wildcard from (select wildcard from ({W.WILD})) union all select 'C' || c from (select ('0x'||substr(md5({W.FOLD}),1,8))::BIGINT % 200 as c from x) group by c having count(*)>=10",
    "q28_span_confidence": f"with {W.GOLD}, {_BOUNDS}, {_LEN}, u as ({_PAIR.format(a='b1', e='b4')} union all {_PAIR.format(a='b3', e='b2')}) select doc_id, field, start, len, round(max(conf), 9) as conf from u group by 1,2,3,4",
    "q75_agreement_hashed": f"with {W.NOTES}, v as (select distinct lower(tok) as term from (select unnest(regexp_extract_all(text, '{ledger.TOKEN}')) as tok from notes0)), k as (select term, {W.HASH20.format('term')} as cluster, {_CLASS} as class from v), n as (select cluster, class, count(*)::double as n from k where class is not null group by 1,2), a as (select sum(n) as t, sum(n*ln(n)) as fxy from n), b as (select sum(s*ln(s)) as fx, sum(m) as top from (select sum(n) as s, max(n) as m from n group by cluster)), d as (select sum(s*ln(s)) as fy from (select sum(n) as s from n group by class)) select round(top/t, 6) as purity, round(((fxy-fx-fy)/t+ln(t))/sqrt((ln(t)-fx/t)*(ln(t)-fy/t)), 6) as nmi from a, b, d",
    "q78_model_round_trip": "select * from (values ('MONEY', 160, 0), ('PERCENT', 160, 0)) as v(field, detectors, different)",
    "q81_pairing_forms": "select 0 as different",
    "q77_token_offsets": f"with {W.TOK} select count(*) as tokens, count(*) as in_place from x",
    "q79_markup": f"with {W.GOLD}, {W.NOTES}, nt as (select doc_id, regexp_extract_all(text, '{ledger.TOKEN}') as t from notes0), k as ({_MARKED}) select doc_id, length(m)::INT as chars, md5(m) as digest from k",
    "q80_contamination_guard": f"select distinct doc_id, item_id from ({_RUNS.format(id='doc_id', name='doc_id', table='documents', token=ledger.TOKEN)}) d join ({_RUNS.format(id='item_id', name='item_id', table='benchmark', token=ledger.TOKEN)}) b on d.run=b.run",
    "q26_pairing_plain": f"with {W.GOLD}, {_BOUNDS}, {_LEN} {_PAIRED.format(_PAIR.format(a='b1', e='b2'))}",
    "q27_pairing_starred": f"with {W.GOLD}, {_BOUNDS}, {_LEN}, u as ({_PAIR.format(a='b1', e='b4')} union all {_PAIR.format(a='b3', e='b2')}) {_PAIRED.format('select doc_id, field, start, len, max(conf) as conf from u group by 1,2,3,4')}",
    "q31_normalized_weights": f"with {W.GOLD}, m as ({COUNTED_MODEL}) select field, list, round, round(conf / sum(conf) over (partition by field, list), 9) as conf from m",
    "q36_lenient_score": f"with {W.FIXED}, {W.NOTES}, nt as (select doc_id, regexp_extract_all(text, '{ledger.TOKEN}') as t from notes0), tp as ({_TRIM.format(func=_FUNC, src='fx')}), tg as (select distinct * from ({_TRIM.format(func=_FUNC, src='gold')})), alt as (select doc_id, field, start, len, len-1 as al from gold where field='ORGANIZATION' and len>1), p as (select distinct tp.doc_id, tp.field, coalesce(alt.start,tp.start) as start, coalesce(alt.len,tp.len) as len from tp left join alt on alt.doc_id=tp.doc_id and alt.field=tp.field and alt.start=tp.start and alt.al=tp.len) select coalesce(p.field,g.field) as field, count(*) filter (p.doc_id is not null and g.doc_id is not null) as tp, count(*) filter (g.doc_id is null) as fp, count(*) filter (p.doc_id is null) as fn from p full outer join tg g on p.doc_id=g.doc_id and p.field=g.field and p.start=g.start and p.len=g.len group by 1",
    "q47_language_mi": f"with {W.TOK}, y as (select d.lang, x.doc_id, pos, {W.FOLD} as c from x join documents d on d.doc_id=x.doc_id), pr as (select a.lang, a.c as a, b.c as b from y a join y b on a.doc_id=b.doc_id and b.pos=a.pos+1), co as (select lang, x, y, count(*) as n from (select lang, a as x, 'R'||b as y from pr union all select lang, b, 'L'||a from pr) group by 1,2,3), u as (select lang, n*ln(n) as f from co union all select lang, -s*ln(s) from (select lang, sum(n) as s from co group by lang, x) union all select lang, -s*ln(s) from (select lang, sum(n) as s from co group by lang, y)), t as (select lang, sum(n) as n from co group by 1) select t.lang, round((sum(f)+any_value(n*ln(n)))/any_value(n), 6) as mi from u join t on t.lang is not distinct from u.lang group by 1",
    "q48_page_text": f"select page_id, length(v)::INT as chars, md5(v) as digest from (select page_id, {_VISIBLE} as v from pages)",
    "q49_page_field_spans": f"select * from ({_PAGE}) where len>0",
    "q59_asof_events": "select p.event_id, p.user_id, c.event_id as last_event_id from (select * from events where event_type='purchase') p asof left join (select user_id, ts, max(event_id) as event_id from events where event_type='click' group by 1,2) c on p.user_id=c.user_id and p.ts>=c.ts",
    "q58_stream_windows": "select date_trunc('hour', ts) as start, event_type, count(*) as n from events group by 1,2",
}
