"""Registered queries of the corpus operators, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .bpe_stream import op8_bpe_stream
from .common import read
from .decontaminate import op10_decontaminate
from .language_id import op3_language_id
from .ngram_join import op5_ngram_join
from .pii import op6_personal_data
from .quality_cnn import op9_quality_cnn
from .quality_rules import op2_line_frequency
from .secret_scan import op4_secret_scan
from .sharding import op1_sharding
from .token_counts import op7_token_counts

#: Operators whose one input is the documents.
ON_DOCUMENTS = (op1_sharding, op2_line_frequency, op3_language_id, op4_secret_scan, op5_ngram_join, op6_personal_data, op7_token_counts, op8_bpe_stream)


def _on_documents(op: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: op(read(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out = {f.__name__: _on_documents(f) for f in ON_DOCUMENTS}
    out["op9_quality_cnn"] = lambda spark, sf_dir: op9_quality_cnn(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))
    out["op10_decontaminate"] = lambda spark, sf_dir: op10_decontaminate(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))
    return out


#: Words, and ASCII letters in lower case.
_WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"
_LOW = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_LINE_FREQUENCY = f"""with d as (select doc_id, source, coalesce(text, '') as text from documents),
w as (select doc_id, source, text, {_WORDS.format("text")} as w from d),
g as (select doc_id, i, array_to_string(w[i:i+7], ' ') as k from (select doc_id, w, unnest(generate_series(1, len(w) - 7)) as i from w where len(w) >= 8)),
again as (select doc_id, count(distinct j) as n_repeat_words from (select doc_id, unnest(generate_series(i, i + 7)) as j from (select *, count(*) over (partition by doc_id, k) as c from g) where c > 1) group by 1),
l as (select doc_id, source, line, i, {_WORDS.format("line")} as lw from (select doc_id, source, unnest(ls) as line, generate_subscripts(ls, 1) as i from (select *, string_split(text, chr(10)) as ls from d)) where regexp_matches(line, '[^\\x20\\x09-\\x0D]')),
dup as (select doc_id, count(*) filter (k > 1) as n_dup_lines from (select doc_id, row_number() over (partition by doc_id, line order by i) as k from l) group by 1),
n as (select doc_id, coalesce(source, chr(1)) as host, {_LOW.format("array_to_string(lw, ' ')")} as line, len(lw) as words from l),
who as (select doc_id, md5(array_to_string(list_sort(list(distinct line)), chr(10))) as identity from n group by 1),
often as (select host, line from n join who using (doc_id) group by 1, 2 having count(distinct identity) > 30),
gone as (select doc_id, cast(sum(words) as bigint) as removed_words from n join often using (host, line) group by 1),
f as (select w.doc_id, len(w) as n_words, cast(coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) as bigint) as word_chars, len(regexp_extract_all(text, '[#*$%&|<>]')) as n_symbols, coalesce(n_dup_lines, 0) as n_dup_lines, coalesce(n_repeat_words, 0) as n_repeat_words, coalesce(removed_words, 0) as removed_words
  from w left join dup using (doc_id) left join again using (doc_id) left join gone using (doc_id)),
v as (select *, n_words < 20 or 100 * n_repeat_words > 30 * n_words as base_failed from f)
select *, not base_failed and not (removed_words > 0 and (n_words - removed_words < 20 or 2 * (n_words - removed_words) < n_words)) as kept from v"""
_NGRAM_JOIN = f"""with recursive w as (select doc_id, {_WORDS.format(_LOW.format("coalesce(text, '')"))} as w from documents),
s as (select distinct doc_id, md5(array_to_string(w[i:i+4], ' ')) as k from (select doc_id, w, unnest(generate_series(1, greatest(len(w) - 4, 1))) as i from w where len(w) > 0)),
n as (select doc_id, count(*) as n from s group by 1),
p as (select a.doc_id as a, b.doc_id as b, count(*) as common from s a join s b on a.k = b.k and a.doc_id < b.doc_id group by 1, 2),
e as (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * common >= 75 * (x.n + y.n - common)),
e2 as (select a, b from e union all select b, a from e),
r as (select doc_id, doc_id as c from w union select r.doc_id, e2.b from r join e2 on e2.a = r.c)
select w.doc_id, coalesce(n.n, 0) as n_shingles, min(r.c) as component_id from w left join n using (doc_id) join r on r.doc_id = w.doc_id group by 1, 2"""


def oracle_sql() -> dict[str, str]:
    """Automata, learned models and tokenizers can't be expressed; their queries are tested against brute force."""
    return {"op2_line_frequency": _LINE_FREQUENCY, "op5_ngram_join": _NGRAM_JOIN}
