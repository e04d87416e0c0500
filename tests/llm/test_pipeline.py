"""The pipeline against a plain version on a small table, and on awkward ones."""

import hashlib
import re
import struct

import numpy as np
import pytest

import corpus_pipeline as P

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOW = {k: k + 32 for k in range(65, 91)}


def test_stages_in_turn(spark, sf_dir, tmp_path):
    docs = P.read(spark, sf_dir, "documents")
    columns, kept = docs.columns, [docs.count()]
    for k, (_, stage) in enumerate(P.STAGES):
        stage(spark, docs, sf_dir).write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        kept.append(docs.count())
        assert k == len(P.STAGES) - 1 or docs.columns == columns
    assert kept == sorted(kept, reverse=True) and kept[-1] > 0.5 * kept[0]
    ids = [r.doc_id for r in docs.collect()]
    assert len(ids) == len(set(ids))
    assert {r.doc_id for r in P.run(spark, sf_dir).select("doc_id").collect()} == set(ids)
    items = [r.text for r in P.read(spark, sf_dir, "benchmark").collect()]
    texts = spark.read.parquet(str(tmp_path / "3")).collect()
    assert not any(x in r.text for r in texts for x in items)


def _quality(docs):
    """Base rules, then lines that more than 30 documents of a host hold; documents count once by the set of their lines."""
    norm = lambda line: " ".join(WORD.findall(line)).translate(LOW)
    held, out = {}, {}
    for host, text in docs.values():
        lines = frozenset(norm(x) for x in text.split("\n") if WORD.search(x))
        for x in lines:
            held.setdefault((host, x), set()).add(lines)
    for i, (host, text) in docs.items():
        w, where = WORD.findall(text), {}
        for k in range(len(w) - 7):
            where.setdefault(tuple(w[k : k + 8]), []).append(k)
        repeated = {x for v in where.values() if len(v) > 1 for k in v for x in range(k, k + 8)}
        often = [x for x in text.split("\n") if WORD.search(x) and len(held[host, norm(x)]) > 30]
        gone = sum(len(WORD.findall(x)) for x in often)
        left = len(w) - gone
        if len(w) < 20 or 100 * len(repeated) > 30 * len(w) or gone and (left < 20 or 2 * left < len(w)):
            continue
        out[i] = host, "\n".join(x for x in text.split("\n") if x not in often)
    return out


def _near(docs):
    sets = {}
    for i, (_, text) in docs.items():
        w = WORD.findall(text.translate(LOW))
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    of = {i: i for i in docs}
    for i in docs:
        for j in docs:
            both = len(sets[i] & sets[j]) if i < j else 0
            if both and 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                low, high = sorted((of[i], of[j]))
                of = {k: low if v == high else v for k, v in of.items()}
    return {i: docs[i] for i in docs if of[i] == i}


def _clean_of(docs, items):
    from entity_engine.llm.decontaminate import LEAST, allowed, best_match

    number = {}
    words = lambda t: np.array([number.setdefault(w, len(number) + 1) for w in re.findall(r"[A-Za-z0-9\u0080-\U0010ffff]+", t.translate(LOW))], np.uint64)
    asked = [w for w in map(words, items) if len(w) >= LEAST]
    return {i: d for i, d in docs.items() if not any(best_match(w, words(d[1]), allowed(len(w))) for w in asked)}


def test_the_whole_against_a_plain_version(spark, sf_dir):
    tokenizers, public = pytest.importorskip("tokenizers"), pytest.importorskip("entity_engine._tokenizer_assets")
    from entity_engine.llm.pii import KINDS, find_spans, model, tag

    docs = {r.doc_id: (r.source, r.text) for r in P.read(spark, sf_dir, "documents").collect()}
    kept = _clean_of(_near(_quality(docs)), [r.text for r in P.read(spark, sf_dir, "benchmark").collect()])
    encode = tokenizers.Tokenizer.from_file(public.path("word_bpe_49k.json"))
    want = {}
    for i, (_, text) in kept.items():
        for s, k, e in reversed(find_spans([text], model())[0]):
            text = text[:s] + tag(KINDS[k], text[s:e]) + text[e:]
        ids = encode.encode(text, add_special_tokens=False).ids
        back = encode.decode(ids, skip_special_tokens=False)
        want[i] = len(ids), hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest(), hashlib.sha256(back.encode()).hexdigest()
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in P.run(spark, sf_dir).collect()}
    assert set(got) == set(want)
    assert sum(got[i] != want[i] for i in got) == 0


def test_odd_and_empty_tables(spark, sf_dir, tmp_path):
    text = " ".join(f"word{k}" for k in range(40))
    rows = [(1, text), (1, text), (2, text + " a.b@c.de"), (3, None), (4, ""), (None, " ".join(f"other{k}" for k in range(30))), (5, " ".join(f"long{k}" for k in range(30000)))]
    docs = spark.createDataFrame([(i, t, None, None, None, 7, 8) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, k_id long, rid long")
    for name, now in (("odd", docs), ("none", docs.limit(0))):
        columns = now.columns
        for k, (_, stage) in enumerate(P.STAGES):
            stage(spark, now, sf_dir).write.parquet(str(tmp_path / f"{name}{k}"))
            now = spark.read.parquet(str(tmp_path / f"{name}{k}"))
            assert k == len(P.STAGES) - 1 or now.columns == columns
        assert sorted(str(r.doc_id) for r in now.collect()) == (["1", "5", "None"] if name == "odd" else [])
