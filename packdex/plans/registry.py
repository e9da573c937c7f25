"""The registry of queries and of the DuckDB SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packdex.operators.records import KINDS

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Registers a function of (spark, sf_dir) under ``name``."""

    def add(f):
        if name in QUERIES:
            raise ValueError(f"{name} is registered already")
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def each_collection(*kinds: str):
    """Makes f(spark, sf_dir, kind) a query over several collections, told apart by the column ``coll``."""

    def wrap(f):
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            parts = [f(spark, sf_dir, k) for k in kinds]
            return reduce(DataFrame.unionByName, [p.select(F.lit(k).alias("coll"), "*") for k, p in zip(kinds, parts)])

        return run

    return wrap


# --- DuckDB text -------------------------------------------------------------

_SOURCE = {
    "R-CONV": "select conv_id as src_id, cast(turn as integer) as sub_id, text from conversations",
    "R-BENCH": "select item_id as src_id, 0 as sub_id, text from benchmark",
    "R-PAGE": r"select page_id as src_id, 0 as sub_id, regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g') as text from pages",
}


def tokens_sql(kind: str) -> str:
    """CTEs src(src_id, sub_id, text), tok(rec, pos, term), nrec(n), byt(n_bytes)."""
    src = _SOURCE.get(kind, "select doc_id as src_id, 0 as sub_id, text from documents")
    width = KINDS[kind]
    split = r"select *, unnest(range(1, len(w) + 1)) as p, unnest(w) as term from (select *, regexp_extract_all(text, '[\p{L}\p{N}]+') as w from "
    if width:
        tok = f"tok as (select dense_rank() over (order by src_id, (p - 1) // {width}) as rec, (p - 1) % {width} + 1 as pos, term from ({split} src))), nrec as (select max(rec) as n from tok)"
    else:
        tok = f"ord as (select *, row_number() over (order by src_id, sub_id) as rec from src), tok as (select rec, p as pos, term from ({split} ord))), nrec as (select count(*) as n from ord)"
    return f"src as ({src}), {tok}, byt as (select cast(sum(strlen(text)) as bigint) as n_bytes from src)"


POST = ", post as (select term, rec, count(*) as f from tok group by term, rec)"
GAPS = POST + ", gap as (select term, rec, f, rec - coalesce(lag(rec) over (partition by term order by rec), 0) as gap from post)"
VOCAB = ", vocab as (select term, count(*) as f_t, cast(sum(f) as bigint) as cf from post group by term)"
POSGAPS = ", pg as (select term, rec, pos, pos - coalesce(lag(pos) over (partition by term, rec order by pos), 0) as gap from tok)"
LENGTHS = ", len as (select rec, count(*) as n_words from tok group by rec), wtot as (select cast(sum(n_words) as bigint) as w, max(n_words) as longest from len)"


def over(kinds: tuple[str, ...], more: str, select: str) -> str:
    """The same select over the CTEs of each collection."""
    return " union all ".join(f"select '{k}' as coll, * from (with recursive {tokens_sql(k)}{more} {select})" for k in kinds)


def one(kind: str, more: str, select: str) -> str:
    return f"with recursive {tokens_sql(kind)}{more} {select}"


def flog2(x: str) -> str:
    return f"(length(bin(cast({x} as bigint))) - 1)"


def gamma(x: str) -> str:
    return f"(2 * {flog2(x)} + 1)"


def delta(x: str) -> str:
    return f"({flog2(x)} + 2 * {flog2(f'{flog2(x)} + 1')} + 1)"


def clog2(x: str) -> str:
    return f"(case when {x} <= 1 then 0 else {flog2(f'greatest({x} - 1, 1)')} + 1 end)"


def trunc(d: str, v: str) -> str:
    return f"(case when {v} <= 1 then 0 when {d} < (cast(1 as bigint) << {clog2(v)}) - {v} then {clog2(v)} - 1 else {clog2(v)} end)"


def golomb(x: str, b: str) -> str:
    return f"(({x} - 1) // {b} + 1 + {trunc(f'(({x} - 1) % {b})', b)})"


def golomb_b(p: str, w: str) -> str:
    return f"(case when {p} >= {w} then 1 else cast(ceil(-ln(2 - cast({p} as double) / {w}) / ln(1 - cast({p} as double) / {w})) as bigint) end)"


def scaled(x: str, b: str) -> str:
    k = flog2(f"({x} - 1) // {b} + 1")
    return f"({k} + 1 + {trunc(f'({x} - 1 - {b} * ((cast(1 as bigint) << {k}) - 1))', f'({b} * (cast(1 as bigint) << {k}))')})"


def big(x: str) -> str:
    return f"cast(coalesce({x}, 0) as bigint)"
