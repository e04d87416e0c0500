"""The ledger corpus: a short note for each order with exact spans of seven fields, as SQL for Spark and DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import store

FIELDS = ("PERSON", "ORGANIZATION", "LOCATION", "DATE", "TIME", "MONEY", "PERCENT")
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations", "benchmark", "pages", "embeddings")
TOKEN = r"\p{L}+|\p{N}+(?:[.,]\p{N}+)*|[^\s\p{L}\p{N}]"


def dialect(sql: str, spark: bool) -> str:
    """HASH(x): 32 bits of an md5; NTOK(x): number of tokens; ITEM(k : a, b)END: the k-th of some constants, from 0."""
    import re

    def one(name: str, form: str, text: str) -> str:
        return re.sub(rf"\b{name}\(((?:[^()]|\((?:[^()]|\([^()]*\))*\))*)\)", lambda m: form.replace("@", m[1]), text)

    sql = one("HASH", "cast(conv(substr(md5(@),1,8),16,10) as bigint)" if spark else "('0x'||substr(md5(@),1,8))::BIGINT", sql)
    sql = one("NTOK", f"size(regexp_extract_all(coalesce(@,''), r'{TOKEN}', 0))" if spark else f"len(regexp_extract_all(coalesce(@,''), '{TOKEN}'))", sql)
    return re.sub(r"ITEM\((.*?) : (.*?)\)END", lambda m: f"element_at(array({m[2]}), cast(1 + {m[1]} as int))" if spark else f"list_extract([{m[2]}], 1 + {m[1]})", sql)


def _title(x: str) -> str:
    return f"(upper(substr({x},1,1)) || lower(substr({x},2)))"


def _pick(source: str, step: int, *options: str | None) -> str:
    """One of the options by a part of a hash; options are SQL, None stands for nothing."""
    whens = " ".join(f"when {k} then {'null' if x is None else x}" for k, x in enumerate(options))
    return f"case cast(floor({source} / {step}) as bigint) % {len(options)} {whens} end"


def _texts(source: str, step: int, *options: str | None) -> str:
    """One of some constants by a part of a hash."""
    items = ", ".join("null" if x is None else f"'{x}'" for x in options)
    return f"ITEM(cast(floor({source} / {step}) as bigint) % {len(options)} : {items})END"


def _letter(source: str, step: int, letters: str) -> str:
    return f"substr('{letters}', cast(1 + cast(floor({source} / {step}) as bigint) % {len(letters)} as int), 1)"


def _name(source: str, first: str, vowels: str, ends: tuple[str, ...]) -> str:
    """A made-up name: two letters and an ending, each by its own part of a hash; ``len(first) * len(vowels) * len(ends)`` of them."""
    n = len(first)
    return f"({_letter(source, 1, first)} || {_letter(source, n, vowels)} || {_texts(source, n * len(vowels), *ends)})"


MONTHS = ("January", "February", "March", "April", "May", "June", "July", "August", "September", "October", "November", "December")
_MONTH = "case month(o_orderdate) " + " ".join(f"when {k + 1} then '{m}'" for k, m in enumerate(MONTHS)) + " end"
#: Endings of made-up names; a name of one kind is never one of another.
SURNAMES = ("son", "man", "ley", "kov", "ber", "ner", "rez", "gan", "mer", "zak", "dis", "ini", "lund", "witz")
GIVEN = ("na", "ry", "el", "nis", "vid")
FIRMS = ("dex", "tra", "com", "gen", "lux", "nix", "vax", "pol", "mec", "syn", "rox", "lan")
PLACES = ("ville", "port", "burg", "field", "mond", "stad", "haven", "ford")
CONSONANTS = "BCDFGHKLMNPRSTVW"
#: Lower-case tokens that are first and last names.
GIVEN_PATTERN, SURNAME_PATTERN = f"^..({'|'.join(GIVEN)})$", f"^..({'|'.join(SURNAMES)})$"

BASE = f"""
lines as (select l_orderkey, min(l_partkey) as pk, min(cast(round(l_discount * 100) as int)) as disc from lineitem group by l_orderkey),
facts as (
  select o_orderkey as doc_id, o_orderdate, HASH(cast(o_orderkey as string)) as h, HASH('names ' || cast(o_orderkey as string)) as g, HASH('words ' || cast(o_orderkey as string)) as e, HASH('firms ' || cast(o_orderkey as string)) as q,
    {_title("c_mktsegment")} as seg, coalesce({_title("p_type")}, 'Misc') as kind, n_name, {_title("r_name")} as region,
    cast(floor(o_totalprice) as bigint) as price, coalesce(disc, 5) as disc, {_MONTH} as mon, day(o_orderdate) as dd, year(o_orderdate) as yy
  from orders left join lines on o_orderkey = l_orderkey left join part on pk = p_partkey
    join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey),
words as (
  select *, cast(h % 4 as int) as tmpl, {_name("g", CONSONANTS[:14], "aeio", SURNAMES)} as lst, {_name("e", CONSONANTS[2:10], "aeio", GIVEN)} as fst,
    {_name("q", CONSONANTS[:12], "aeou", FIRMS)} as stem, {_name("cast(floor(q / 1000) as bigint)", CONSONANTS[4:14], "aei", PLACES)} as city
  from facts),
surfaces as (
  select *, {_pick("h", 4, "lst", "fst || ' ' || lst", "substr(fst,1,1) || ' . ' || lst", "fst || ' ' || lst", "lst")} as person,
    {_pick("h", 20, "stem", "stem || ' Corp'", "stem", "stem || ' Inc'", "lst || ' Co'", "stem || ' Group'", "stem", "seg || ' ' || kind || ' Inc'")} as org,
    {_pick("h", 160, "city", "region", "city", "n_name", "city")} as loc,
    {_pick("h", 800, "'$' || price", "'$' || cast(floor(price / 1000) as bigint) || ' thousand'", "'$' || price")} as money,
    {_pick("h", 2400, "mon || ' ' || dd || ' , ' || yy", "mon || ' ' || yy", "mon || ' ' || dd", "'first ' || (2 + h % 9) || ' months of fiscal ' || yy", "'fiscal ' || yy")} as dat,
    {_pick("h", 12000, "disc || '%'", "disc || ' percent'")} as pct,
    case when h % 40 = 0 then (1 + e % 12) || ' : 30 a . m .' end as tim,
    {_pick("g", 7, "'person'", "'firm'", None)} as again
  from words),
notes as (
  select *,
    case tmpl when 0 then {_texts("e", 1, "Mr .", "Dr .", "Chairman", None, "analyst", None)} when 1 then {_texts("e", 1, "Shares of", "Officials at", None, "A unit of", None)} when 2 then {_texts("e", 1, "Officials in", "In", None, "Traders in")} else {_texts("e", 1, "On", "Since", "In")} end as s0,
    case tmpl when 0 then person when 1 then org when 2 then loc else dat end as s1,
    case tmpl when 0 then {_texts("e", 6, "of", "left", "joined", "said", "sued")} when 1 then {_texts("e", 6, "named", "said", "sued", "fell after", "hired")} when 2 then {_texts("e", 6, "said", "saw", "approved", ", where")} else {_texts("e", 6, ",", "said", "told", ", says")} end as s2,
    case tmpl when 0 then org when 1 then person when 2 then org else person end as s3,
    case tmpl when 0 then {_texts("e", 30, "in", "from", "near", "and")} when 1 then {_texts("e", 30, "in", "of", "from", ", now in")} when 2 then {_texts("e", 30, "paid", "owes", "will spend")} else {_texts("e", 30, "paid", "asked for", "lost")} end as s4,
    case tmpl when 0 then loc when 1 then loc when 2 then money else money end as s5,
    case tmpl when 0 then {_texts("e", 120, "and paid", "for", "after a loss of")} when 1 then {_texts("e", 120, "on", "in", "since")} when 2 then {_texts("e", 120, "or", ", about", "and")} else {_texts("e", 120, "from", "to", "against", "with")} end as s6,
    case tmpl when 0 then money when 1 then dat when 2 then pct else org end as s7,
    case tmpl when 0 then {_texts("e", 480, "on", "in", "by")} when 1 then {_texts("e", 480, "for", "and paid", "with")} when 2 then {_texts("e", 480, "to", "from", ", adds", ", according to", "by")} else {_texts("e", 480, "in", "from", "of", "and")} end as s8,
    case tmpl when 0 then dat when 1 then money when 2 then person else loc end as s9,
    case when tim is null then {_texts("e", 2400, "today .", "again .", ".")} else 'at' end as s10, tim as s11,
    {_texts("e", 7200, "It rose", "Sales fell", "Prices rose", "It lost")} || ' ' || {_texts("e", 28800, "by", "some", "about")} as s12,
    case tmpl when 2 then dat else pct end as s13, '.' as s14,
    case again when 'person' then lst when 'firm' then stem end as s15,
    case when again is not null then {_texts("g", 21, "declined to comment .", "said so .", "had no comment .", "was calm .")} end as s16
  from surfaces),
texts as (select *, concat_ws(' ', {", ".join(f"s{k}" for k in range(17))}) as text from notes)
"""
#: Which slot holds which field, by template; the last one repeats a name of the note.
SLOTS = {
    1: ("PERSON", "ORGANIZATION", "LOCATION", "DATE"), 3: ("ORGANIZATION", "PERSON", "ORGANIZATION", "PERSON"), 5: ("LOCATION", "LOCATION", "MONEY", "MONEY"), 7: ("MONEY", "DATE", "PERCENT", "ORGANIZATION"),
    9: ("DATE", "MONEY", "PERSON", "LOCATION"), 11: ("TIME",) * 4, 13: ("PERCENT", "PERCENT", "DATE", "PERCENT"),
}
_FIELD = {k: "case tmpl " + " ".join(f"when {t} then '{x}'" for t, x in enumerate(f)) + " end" for k, f in SLOTS.items()} | {15: "case again when 'person' then 'PERSON' else 'ORGANIZATION' end"}

NOTES = f"with {BASE} select doc_id, text, o_orderdate, tmpl from texts"
_SIZES = ", ".join(f"NTOK(s{k}) as n{k}" for k in range(max(_FIELD) + 1))
_STARTS = ", ".join(f"{' + '.join(f'n{j}' for j in range(k))} as b{k}" for k in _FIELD)
_SPANS = " union all ".join(f"select doc_id, {f} as field, cast(b{k} as int) as start, cast(n{k} as int) as len, s{k} as surface from placed where s{k} is not null" for k, f in _FIELD.items())
GOLD = f"with {BASE}, sized as (select *, {_SIZES} from notes), placed as (select *, {_STARTS} from sized) {_SPANS}"
#: Notes that train, by the least hashes; the others are dealt to two parts by another hash, whatever their number.
TRAIN = 318
SPLIT = f"""with k as (select o_orderkey, md5(cast(o_orderkey as string)) || cast(o_orderkey as string) as k from orders),
last as (select max(k) as last from (select k from k order by k limit {TRAIN}) as t)
select o_orderkey as doc_id, case when k <= last then 'train' when HASH('part ' || cast(o_orderkey as string)) % 2 = 0 then 'valid' else 'test' end as part from k cross join last"""


def views(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES[:8]) -> None:
    for t in names:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)


def run(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    views(spark, sf_dir)
    return spark.sql(dialect(sql, True))


def _slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The notes by slot, rendered once a session and written to the shared folder."""
    columns = ", ".join(f"s{k}" for k in range(17))
    return store.frame(spark, f"ledger {sf_dir}", lambda: run(spark, sf_dir, f"with {BASE} select doc_id, o_orderdate, tmpl, again, {columns} from notes"))


def notes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _slots(spark, sf_dir).select("doc_id", F.concat_ws(" ", *[f"s{k}" for k in range(17)]).alias("text"), "o_orderdate", "tmpl")


def gold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, field, start, len, surface) of every instance, in one pass over the slots."""
    sizes = F.transform(F.array(*[f"s{k}" for k in range(17)]), lambda x: F.size(F.regexp_extract_all(F.coalesce(x, F.lit("")), F.lit(TOKEN), F.lit(0))))
    span = lambda k: F.struct(F.expr(_FIELD[k]).alias("field"), F.aggregate(F.slice("n", 1, k), F.lit(0), lambda a, x: a + x).alias("start"), F.get("n", F.lit(k)).alias("len"), F.col(f"s{k}").alias("surface"))
    return _slots(spark, sf_dir).withColumn("n", sizes).select("doc_id", F.inline(F.array(*map(span, _FIELD)))).filter("surface is not null")


def split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id and part, without a sort of all keys: the last training key is one small row."""
    return run(spark, sf_dir, SPLIT)
