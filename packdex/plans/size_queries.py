"""Registered queries about codes and index sizes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from packdex.functions import codes as C
from packdex.functions.selector import canonical_codes, code_lengths, selector_histogram
from packdex.operators import invert as I
from packdex.operators import layouts as L
from packdex.operators.records import record_order, records_from, text_bytes, tokens
from packdex.plans import registry as R
from packdex.plans.registry import big, each_collection, one, over, query
from packdex.sources.storage import kept, once
from packdex.sources.tables import read

SIZED = ("R-DOC", "R-P40", "R-P88", "R-CONV")


def recs(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return once(spark, "records", sf_dir, kind, lambda: records_from(spark, sf_dir, kind))


def toks(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return tokens(recs(spark, sf_dir, kind))


def n_records(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return recs(spark, sf_dir, kind).agg(F.count("*").alias("n"))


def gaps_of(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(term, rec, f, seg, gap): the staging table that all sizes of record-level entries are taken from."""
    return once(spark, "gaps", sf_dir, kind, lambda: L.gaps_of(toks(spark, sf_dir, kind)))


def postings_of(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return gaps_of(spark, sf_dir, kind).select("term", "rec", "f")


def word_gaps(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(term, gpos, gap) of the word-level form."""
    return once(spark, "words", sf_dir, kind, lambda: I.split_gaps(I.invert_words(toks(spark, sf_dir, kind)), ["term"], "gpos"))


def place_gaps(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(rec, pos, term, gap) of all words."""
    return once(spark, "places", sf_dir, kind, lambda: L.position_gaps(toks(spark, sf_dir, kind)))


def sized(spark: SparkSession, sf_dir: str, kind: str, row: DataFrame) -> DataFrame:
    """``row`` with nbits, and its share of the text in hundredths of a per cent."""
    return row.crossJoin(text_bytes(spark, sf_dir, kind)).select(*row.columns, L.percent().alias("pct_x100"))


def sized_sql(more: str, bits: str) -> str:
    return over(SIZED, more + f", s as ({bits})", "select s.*, s.nbits * 10000 // (n_bytes * 8) as pct_x100 from s, byt")


# --- codes -------------------------------------------------------------------


@query("gap_transform", "with g(i, x) as (values (1, 4), (2, 5), (3, 9), (4, 11), (5, 12), (6, 17)), r as (select doc_id + 1 as x, lang from documents) select 'sample' as term, cast(x as bigint) as value, cast(x - coalesce(lag(x) over (order by i), 0) as bigint) as gap from g union all select lang, x, x - coalesce(lag(x) over (partition by lang order by x), 0) from r")
def gap_transform(spark, sf_dir):
    sample = spark.sql("select 'sample' as term, cast(col1 as bigint) as value from values (4), (5), (9), (11), (12), (17)")
    rows = read(spark, sf_dir, "documents", "doc_id", "lang").select(F.col("lang").alias("term"), (F.col("doc_id") + 1).alias("value"))
    return I.split_gaps(sample.union(rows), ["term"], "value", shift=8)


@query("gap_inverse", "select lang as term, doc_id + 1 as value from documents")
def gap_inverse(spark, sf_dir):
    rows = read(spark, sf_dir, "documents", "doc_id", "lang").select(F.col("lang").alias("term"), (F.col("doc_id") + 1).alias("value"))
    gaps = I.split_gaps(rows, ["term"], "value", shift=8).withColumn("place", F.row_number().over(Window.partitionBy("term").orderBy("value"))).drop("value")
    return I.from_gaps(gaps, ["term"], "place", shift=6).select("term", "value")


@query("code_unary", "select cast(k as bigint) as k, repeat('0', cast(k as integer) - 1) || '1' as code from range(1, 17) t(k)")
def code_unary(spark, sf_dir):
    return spark.range(1, 17).select(F.col("id").alias("k"), C.str_unary("id").alias("code"))


_G = "(repeat('0', {0}) || bin(cast({1} as bigint)))"


def _gamma_str(x: str) -> str:
    return _G.format(R.flog2(x), x)


def _trunc_str(d: str, v: str) -> str:
    short = f"((cast(1 as bigint) << {R.clog2(v)}) - {v})"
    return f"(case when {v} <= 1 then '' when {d} < {short} then (case when {R.clog2(v)} = 1 then '' else lpad(bin(cast({d} as bigint)), cast({R.clog2(v)} - 1 as integer), '0') end) else lpad(bin(cast({d} + {short} as bigint)), cast({R.clog2(v)} as integer), '0') end)"


@query("code_table", f"select cast(x as bigint) as x, {_gamma_str('x')} as gamma, {_gamma_str(R.flog2('x') + ' + 1')} || substr(bin(cast(x as bigint)), 2) as delta, cast({R.gamma('x')} as bigint) as gamma_bits, cast({R.delta('x')} as bigint) as delta_bits from range(1, 2001) t(x)")
def code_table(spark, sf_dir):
    return spark.range(1, 2001).select(F.col("id").alias("x"), C.str_gamma("id").alias("gamma"), C.str_delta("id").alias("delta"), C.bits_gamma("id").alias("gamma_bits"), C.bits_delta("id").alias("delta_bits"))


_SCALED_K = R.flog2("(x - 1) // b + 1")


@query("code_scaled", f"select x, b, repeat('0', cast({_SCALED_K} as integer)) || '1' || {_trunc_str(f'(x - 1 - b * ((cast(1 as bigint) << {_SCALED_K}) - 1))', f'(b * (cast(1 as bigint) << {_SCALED_K}))')} as code, cast({R.scaled('x', 'b')} as bigint) as nbits from (select cast(x as bigint) as x, cast(b as bigint) as b from range(1, 200) s(x), range(1, 12) t(b))")
def code_scaled(spark, sf_dir):
    """Words of the doubling vector under several scales."""
    rows = spark.range(1, 200).withColumnRenamed("id", "x").crossJoin(spark.range(1, 12).withColumnRenamed("id", "b"))
    return rows.select("x", "b", C.str_scaled("x", "b").alias("code"), C.bits_scaled("x", "b").cast("bigint").alias("nbits"))


@query("gamma_delta_crossover", f"select gamma_bits - delta_bits as saved, count(*) as n, min(x) as first_x, max(x) as last_x from (select cast(x as bigint) as x, cast({R.gamma('x')} as bigint) as gamma_bits, cast({R.delta('x')} as bigint) as delta_bits from range(1, 100001) t(x)) group by 1")
def gamma_delta_crossover(spark, sf_dir):
    rows = spark.range(1, 100_001).select(F.col("id").alias("x"), (C.bits_gamma("id") - C.bits_delta("id")).alias("saved"))
    return rows.groupBy("saved").agg(F.count("*").alias("n"), F.min("x").alias("first_x"), F.max("x").alias("last_x"))


@query("code_truncated_binary", f"select cast(v as bigint) as v, cast(d as bigint) as d, {_trunc_str('d', 'v')} as code, cast({R.trunc('d', 'v')} as bigint) as nbits from range(1, 41) a(v), range(0, 40) b(d) where d < v")
def code_truncated_binary(spark, sf_dir):
    rows = spark.range(1, 41).select(F.col("id").alias("v"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("id") - 1)).alias("d"))
    return rows.select("v", "d", C.str_trunc("d", "v").alias("code"), C.bits_trunc("d", "v").alias("nbits"))


def _vector_sql(vector: list[int], top: int) -> str:
    ends = [sum(vector[: k + 1]) for k in range(len(vector))]
    k = "(" + " + ".join(f"(case when x > {e} then 1 else 0 end)" for e in ends) + ")"
    start = "(case " + " ".join(f"when {k} = {i} then {e}" for i, e in enumerate([0, *ends[:-1]])) + " end)"
    size = "(case " + " ".join(f"when {k} = {i} then {v}" for i, v in enumerate(vector)) + " end)"
    parts = f"select cast(x as bigint) as x, {k} + 1 as k, x - 1 - {start} as d, {size} as v from range(1, {top + 1}) t(x)"
    return f"select x, cast(k as bigint) as k, repeat('0', cast(k - 1 as integer)) || '1' || {_trunc_str('d', 'v')} as code, cast(k + {R.trunc('d', 'v')} as bigint) as nbits from ({parts})"


@query("code_vector_triple", _vector_sql([9, 27, 81], 117))
def code_vector_triple(spark, sf_dir):
    return vector_codes(spark, C.vector_family("geometric", 9, 3, 3), 117)


@query("code_vector", _vector_sql([3, 5, 9, 17, 100], 134))
def code_vector(spark, sf_dir):
    return vector_codes(spark, [3, 5, 9, 17, 100], 134)


def vector_codes(spark, vector, top):
    k, _, _ = C.vector_parts("id", vector)
    return spark.range(1, top + 1).select(F.col("id").alias("x"), k.alias("k"), C.str_vector("id", vector).alias("code"), C.bits_vector("id", vector).cast("bigint").alias("nbits"))


def _selector_sql(vector: list[int], top: int, selector: str) -> str:
    base = _vector_sql(vector, top)
    inner = base[base.index("from (") :]
    huff = {k: c for k, c in canonical_codes(code_lengths({k: 1 << (len(vector) - k) for k in range(len(vector))})).items()}
    code = {"gamma": _gamma_str("k"), "binary": f"lpad(bin(cast(k - 1 as bigint)), {C.ceil_log2(len(vector))}, '0')", "huffman": "(case " + " ".join(f"when k = {k + 1} then '{c}'" for k, c in huff.items()) + " end)"}[selector]
    return f"select x, '{selector}' as selector, code || tail as code, cast(length(code) + length(tail) as bigint) as nbits from (select x, {code} as code, {_trunc_str('d', 'v')} as tail {inner})"


_SELECTED = [3, 5, 9, 17, 100]


@query("code_vector_selectors", " union all ".join(f"select * from ({_selector_sql(_SELECTED, 134, how)})" for how in ("gamma", "binary", "huffman")))
def code_vector_selectors(spark, sf_dir):
    """The same buckets with their numbers in gamma, in as many bits each, and in a Huffman code."""
    huff = canonical_codes(code_lengths({k: 1 << (len(_SELECTED) - k) for k in range(len(_SELECTED))}))
    rows, parts = spark.range(1, 135), []
    for how in ("gamma", "binary", "huffman"):
        parts.append(rows.select(F.col("id").alias("x"), F.lit(how).alias("selector"), C.str_vector("id", _SELECTED, how, huff).alias("code"), C.bits_vector("id", _SELECTED, how, huff).cast("bigint").alias("nbits")))
    return reduce(DataFrame.union, parts)


@query("code_vector_doubling", f"select cast(x as bigint) as x, {_gamma_str('x')} as code, cast({R.gamma('x')} as bigint) as nbits from range(1, 4096) t(x)")
def code_vector_doubling(spark, sf_dir):
    """Buckets 1, 2, 4, ... with unary numbers: the words of gamma."""
    vector = C.vector_family("double", 1, buckets=12)
    return spark.range(1, 4096).select(F.col("id").alias("x"), C.str_vector("id", vector).alias("code"), C.bits_vector("id", vector).cast("bigint").alias("nbits"))


@query("code_golomb", f"select p, w, b, x, cast({R.golomb('x', 'b')} as bigint) as nbits, repeat('0', cast((x - 1) // b as integer)) || '1' || {_trunc_str('((x - 1) % b)', 'b')} as code from (select cast(p as bigint) as p, cast(w as bigint) as w, {R.golomb_b('p', 'w')} as b, cast(x as bigint) as x from range(1, 12) a(p), range(10, 60, 7) b(w), range(1, 30) c(x))")
def code_golomb(spark, sf_dir):
    rows = spark.range(1, 12).withColumnRenamed("id", "p").crossJoin(spark.range(10, 60, 7).withColumnRenamed("id", "w")).crossJoin(spark.range(1, 30).withColumnRenamed("id", "x")).withColumn("b", C.golomb_b("p", "w"))
    return rows.select("p", "w", "b", "x", C.bits_golomb("x", "b").alias("nbits"), C.str_golomb("x", "b").alias("code"))


@query("entry_bitstring", one("R-BENCH", R.GAPS, f"select term, count(*) as n_post, string_agg({_gamma_str('gap')}, '' order by rec) as bits from gap group by term"))
def entry_bitstring(spark, sf_dir):
    gaps = L.gaps_of(toks(spark, sf_dir, "R-BENCH")).withColumn("code", C.str_gamma("gap"))
    return gaps.groupBy("term").agg(F.count("*").alias("n_post"), F.expr("listagg(code, '') within group (order by rec)").alias("bits"))


# --- sizes of entries --------------------------------------------------------


def size_key(name: str, bits, sql_bits: str):
    @query(name, sized_sql(R.GAPS, f"select count(*) as n_post, {big(f'sum({sql_bits})')} as nbits from gap"))
    @each_collection(*SIZED)
    def run(spark, sf_dir, kind):
        row = gaps_of(spark, sf_dir, kind).agg(F.count("*").alias("n_post"), L.total("nbits", bits()))
        return sized(spark, sf_dir, kind, row)

    return run


size_key("size_gamma", lambda: C.bits_gamma("gap"), R.gamma("gap"))
size_key("size_delta", lambda: C.bits_delta("gap"), R.delta("gap"))
size_key("size_freq_gamma", lambda: C.bits_gamma("f"), R.gamma("f"))
size_key("size_pair_44", lambda: F.lit(44), "44")


@query("size_fixed_binary", sized_sql(R.POST, f"select count(*) as n_post, cast(count(*) * any_value({R.clog2('n')}) as bigint) as nbits from post, nrec"))
@each_collection(*SIZED)
def size_fixed_binary(spark, sf_dir, kind):
    post = postings_of(spark, sf_dir, kind).select("term", "rec").agg(F.count("*").alias("n_post"))
    row = post.crossJoin(n_records(spark, sf_dir, kind)).select("n_post", (F.col("n_post") * C.clog2("n")).cast("bigint").alias("nbits"))
    return sized(spark, sf_dir, kind, row)


@query("size_raw_classic", sized_sql(R.POST, "select count(*) as n_post, cast(count(*) * 96 + sum(f) * 32 as bigint) as nbits from post"))
@each_collection(*SIZED)
def size_raw_classic(spark, sf_dir, kind):
    post = postings_of(spark, sf_dir, kind)
    return sized(spark, sf_dir, kind, post.agg(F.count("*").alias("n_post"), (F.count("*") * 96 + F.sum("f") * 32).cast("bigint").alias("nbits")))


SCALE = ", med as (select term, quantile_disc(gap, 0.5) as median from gap group by term), sc as (select term, median, greatest(n // median, 1) as q, greatest(n // greatest(n // median, 1), 1) as b from med, nrec)"
_BODY = big(f"sum({R.scaled('gap', 'b')})")


@query("size_scaled_median", sized_sql(R.GAPS + SCALE, f"select (select {_BODY} from gap join sc using (term)) + (select {big('sum(' + R.gamma('q') + ')')} from sc) as nbits"))
@each_collection(*SIZED)
def size_scaled_median(spark, sf_dir, kind):
    row = L.scaled_bits(gaps_of(spark, sf_dir, kind), n_records(spark, sf_dir, kind), ["term", "seg"])
    return sized(spark, sf_dir, kind, row.select((F.col("body") + F.col("parameters")).alias("nbits")))


@query("scaled_param_overhead", over(SIZED, R.GAPS + SCALE, f"select (select {_BODY} from gap join sc using (term)) as body, (select {big('sum(' + R.gamma('q') + ')')} from sc) as parameters"))
@each_collection(*SIZED)
def scaled_param_overhead(spark, sf_dir, kind):
    return L.scaled_bits(gaps_of(spark, sf_dir, kind), n_records(spark, sf_dir, kind), ["term", "seg"])


#: Ways to choose the scale of an entry, as expressions of its gaps and of n, the number of records.
_CHOICES = {"median": ("quantile_disc(gap, 0.5)", "percentile_disc(0.5) within group (order by gap)"), "mean": ("sum(gap) // count(*)", "sum(gap) div count(*)"), "even": ("max(n) // count(*)", "max(n) div count(*)"), "least": ("min(gap)", "min(gap)"), "largest": ("max(gap)", "max(gap)")}


@query("scaled_param_ablation", over(("R-DOC",), R.GAPS + ", ".join(["", *(f"c_{how} as (select term, greatest(cast({sql} as bigint), 1) as b from gap, nrec group by term)" for how, (sql, _) in _CHOICES.items())]), " union all ".join(f"select '{how}' as how, {_BODY} as nbits from gap join c_{how} using (term)" for how in _CHOICES)))
@each_collection("R-DOC")
def scaled_param_ablation(spark, sf_dir, kind):
    gaps = gaps_of(spark, sf_dir, kind).crossJoin(F.broadcast(n_records(spark, sf_dir, kind)))
    choice = gaps.groupBy("term").agg(*(F.greatest(F.expr(e).cast("bigint"), F.lit(1).cast("bigint")).alias(how) for how, (_, e) in _CHOICES.items()))
    row = gaps.join(choice, "term").agg(*(L.total(how, C.bits_scaled("gap", how)) for how in _CHOICES))
    return row.select(F.expr(f"stack({len(_CHOICES)}, " + ", ".join(f"'{h}', {h}" for h in _CHOICES) + ") as (how, nbits)"))


_EVERY = tuple(1 << k for k in range(14))


@query("scaled_param_best", over(("R-CONV",), R.GAPS + SCALE + ", best as (select term, min(nbits) as nbits from (select term, c, sum(" + R.scaled("gap", "c") + ") as nbits from (select term, gap, unnest(list_distinct([" + ", ".join(map(str, _EVERY)) + ", b])) as c from gap join sc using (term)) group by term, c) group by term)", f"select (select {_BODY} from gap join sc using (term)) as median_bits, {big('sum(nbits)')} as best_bits from best"))
@each_collection("R-CONV")
def scaled_param_best(spark, sf_dir, kind):
    """What the median costs against the best scale of each entry, among powers of two and the median's own."""
    gaps = gaps_of(spark, sf_dir, kind)
    m = L.medians(gaps, ["term"]).select("term", "median").crossJoin(F.broadcast(n_records(spark, sf_dir, kind))).select("term", C.quantise_b("n", "median").alias("b"))
    sums = [F.sum(C.bits_scaled("gap", c)).alias(f"c{c}") for c in _EVERY]
    each = gaps.join(m, "term").groupBy("term").agg(F.sum(C.bits_scaled("gap", "b")).alias("own"), *sums)
    return each.agg(L.total("median_bits", F.col("own")), L.total("best_bits", F.least("own", *(f"c{c}" for c in _EVERY))))


@query("selector_histogram", over(SIZED, R.GAPS, f"select cast({R.flog2('gap')} as bigint) as symbol, count(*) as n from gap group by 1"))
@each_collection(*SIZED)
def selector_histograms(spark, sf_dir, kind):
    return selector_histogram(gaps_of(spark, sf_dir, kind))


@query("size_selector_huffman")
@each_collection(*SIZED)
def size_selector_huffman(spark, sf_dir, kind):
    """Total bits with one Huffman selector code for all entries; selectors and offsets apart."""
    counts = {r.symbol: r.n for r in selector_histogram(gaps_of(spark, sf_dir, kind)).collect()}  # 64 rows at most
    codes = canonical_codes(code_lengths(counts)) if counts else {}
    selectors, offsets = sum(n * len(codes[s]) for s, n in counts.items()), sum(n * s for s, n in counts.items())
    row = spark.createDataFrame([(selectors, offsets, selectors + offsets)], "selector_bits bigint, offset_bits bigint, nbits bigint")
    return sized(spark, sf_dir, kind, row)


@query("freq_code_ablation", over(SIZED, R.POST, f"select count(*) as n_post, {big('sum(' + R.gamma('f') + ')')} as gamma, {big('sum(' + R.delta('f') + ')')} as delta, {big('sum(f)')} as unary, {big('sum(' + R.golomb('f', '2') + ')')} as golomb_2 from post"))
@each_collection(*SIZED)
def freq_code_ablation(spark, sf_dir, kind):
    post = postings_of(spark, sf_dir, kind)
    return post.agg(F.count("*").alias("n_post"), L.total("gamma", C.bits_gamma("f")), L.total("delta", C.bits_delta("f")), L.total("unary", C.bits_unary("f")), L.total("golomb_2", C.bits_golomb("f", 2)))


# --- positions and layouts ---------------------------------------------------

_CF = ", cfs as (select term, count(*) as cf from tok group by term), lc as (select term, rec, f, n_words from post join len using (rec))"
_POS = R.POST + R.POSGAPS + R.LENGTHS + _CF
_GLOBAL = f", gb as (select term, cf, {R.golomb_b('cf', 'w')} as b from cfs, wtot)"
_CAPPED = f", gb as (select term, cf, {R.golomb_b('greatest(cf * longest, w)', '(w * longest)')} as b from cfs, wtot)"
_POS_BITS = {
    "delta": f"select {big('sum(' + R.delta('gap') + ')')} as nbits from pg",
    "global": f"select (select {big('sum(' + R.golomb('gap', 'b') + ')')} from pg join gb using (term)) + (select {big('sum(' + R.gamma('cf') + ')')} from gb) as nbits",
    "local": f"select (select {big('sum(' + R.golomb('gap', 'b') + ')')} from pg join (select term, rec, {R.golomb_b('f', 'n_words')} as b from lc) using (term, rec)) + (select {big('sum(' + R.gamma('n_words') + ')')} from len) as nbits",
}


def position_key(name: str, how: str, cap: bool = False):
    @query(name, sized_sql(_POS + (_CAPPED if cap else _GLOBAL), _POS_BITS[how]))
    @each_collection(*SIZED)
    def run(spark, sf_dir, kind):
        row = L.position_bits(toks(spark, sf_dir, kind), cap, place_gaps(spark, sf_dir, kind), postings_of(spark, sf_dir, kind))[how]
        return sized(spark, sf_dir, kind, row.select((F.col("body") + F.col("stored")).alias("nbits")))

    return run


position_key("size_positions_delta", "delta")
position_key("size_positions_global", "global")
position_key("size_positions_local", "local")
position_key("size_positions_global_capped", "global", cap=True)

_WORD = (
    ", len as (select rec, count(*) as n_words from tok group by rec), st as (select rec, coalesce(sum(n_words) over (order by rec rows between unbounded preceding and 1 preceding), 0) as before from len)"
    ", wp as (select term, cast(before + pos as bigint) as gpos from tok join st using (rec)), wg as (select term, gpos - coalesce(lag(gpos) over (partition by term order by gpos), 0) as gap from wp)"
    ", wn as (select count(*) as n from tok), wm as (select term, quantile_disc(gap, 0.5) as median from wg group by term), ws as (select term, greatest(n // median, 1) as q, greatest(n // greatest(n // median, 1), 1) as b from wm, wn)"
)
_WORD_BITS = f"select (select {_BODY} from wg join ws using (term)) + (select {big('sum(' + R.gamma('q') + ')')} from ws) as nbits"


@query("size_word_level", sized_sql(_WORD, _WORD_BITS))
@each_collection(*SIZED)
def size_word_level(spark, sf_dir, kind):
    row = L.scaled_bits(word_gaps(spark, sf_dir, kind), toks(spark, sf_dir, kind).agg(F.count("*").alias("n")), ["term"])
    return sized(spark, sf_dir, kind, row.select((F.col("body") + F.col("parameters")).alias("nbits")))


_PAIRS = ", nx as (select rec, term as a, lead(term) over (partition by rec order by pos) as b from tok), pairs as (select distinct rec, a, b from nx where b is not null)"
_LAYOUTS = (
    R.GAPS + SCALE + R.POSGAPS + R.LENGTHS.replace(", len as", ", len0 as").replace("from len)", "from len0)") + ", cfs as (select term, count(*) as cf from tok group by term)" + _GLOBAL + _WORD + _PAIRS
    + f", z as (select (select {_BODY} from gap join sc using (term)) + (select {big('sum(' + R.gamma('q') + ')')} from sc) as ids, (select {big('sum(' + R.gamma('f') + ')')} from gap) as freq,"
    + f" ({_POS_BITS['global']}) as pos, ({_WORD_BITS}) as word, (select 8 * count(*) from pairs) as pairs)"
)
_LAYOUT_ROWS = " union all ".join(f"select '{k}' as layout, cast({e} as bigint) as nbits from z" for k, e in {"record": "ids", "frequency": "ids + freq", "position": "ids + freq + pos", "word_level": "word", "pair_signature": "ids + freq + pairs"}.items())


@query("size_layouts", over(("R-DOC", "R-P88"), _LAYOUTS, f"select layout, nbits, nbits * 10000 // (n_bytes * 8) as pct_x100 from ({_LAYOUT_ROWS}), byt"))
@each_collection("R-DOC", "R-P88")
def size_layouts(spark, sf_dir, kind):
    return sized(spark, sf_dir, kind, L.layout_bits(toks(spark, sf_dir, kind), n_records(spark, sf_dir, kind), gaps_of(spark, sf_dir, kind), place_gaps(spark, sf_dir, kind), word_gaps(spark, sf_dir, kind)))


@query("length_table_bits", over(SIZED, R.LENGTHS, f"select count(*) as n, {big('sum(' + R.gamma('n_words') + ')')} as gamma, {big('sum(' + R.delta('n_words') + ')')} as delta, {big('sum(' + R.golomb('n_words', '(w // (select count(*) from len))') + ')')} as golomb from len, wtot"))
@each_collection(*SIZED)
def length_table_bits(spark, sf_dir, kind):
    lengths = I.record_lengths(toks(spark, sf_dir, kind))
    mean = lengths.agg(C.div(F.sum("n_words"), F.count("*")).alias("b"))
    return lengths.crossJoin(F.broadcast(mean)).agg(F.count("*").alias("n"), L.total("gamma", C.bits_gamma("n_words")), L.total("delta", C.bits_delta("n_words")), L.total("golomb", C.bits_golomb("n_words", "b")))


@query("table_memory", over(SIZED, R.LENGTHS, f"select n as records, n * 4 as raw_bytes, ({big('sum(' + R.gamma('n_words') + ')')} + 7) // 8 as gamma_bytes, ({big('sum(' + R.delta('n_words') + ')')} + 7) // 8 as delta_bytes, (n + 7) // 8 as address_bytes, n * 8 as full_address_bytes from len, nrec group by n"))
@each_collection(*SIZED)
def table_memory(spark, sf_dir, kind):
    """Bytes of the tables beside the vocabulary: record lengths raw and in code, addresses at a bit and at a pointer a record."""
    lengths = I.record_lengths(toks(spark, sf_dir, kind)).agg(L.total("g", C.bits_gamma("n_words")), L.total("d", C.bits_delta("n_words")))
    up = lambda c: C.div(F.col(c) + 7, F.lit(8))
    return lengths.crossJoin(n_records(spark, sf_dir, kind)).select(F.col("n").alias("records"), (F.col("n") * 4).alias("raw_bytes"), up("g").alias("gamma_bytes"), up("d").alias("delta_bytes"), up("n").alias("address_bytes"), (F.col("n") * 8).alias("full_address_bytes"))


_ENTRY_ROWS = R.GAPS + SCALE + f", er as (select term, count(*) as f_t, cast(sum(f) as bigint) as cf, any_value(b) as b, cast(sum({R.scaled('gap', 'b')}) + any_value({R.gamma('q')}) as bigint) as nbits, cast((sum({R.scaled('gap', 'b')}) + 7) // 8 as bigint) as entry_bytes from gap join sc using (term) group by term)"


@query("vocabulary_entries", one("R-CONV", _ENTRY_ROWS, "select term, f_t, cf, b, nbits, entry_bytes from er"))
def vocabulary_entries(spark, sf_dir):
    """What the vocabulary of a stored index says of each word: counts, parameter, bits and bytes of its entry."""
    from packdex.sources.index_store import index_of

    x = index_of(spark, sf_dir, "R-CONV", shift=62)
    return x.entries.select("term", F.col("n_post").alias("f_t"), F.col("n_occ").alias("cf"), F.col("param").alias("b"), "nbits", F.octet_length("p_rec").cast("bigint").alias("entry_bytes"))


#: Bytes of a vocabulary row beside its string.
ROW_BYTES = 13
BUDGET = 200_000


def within_budget(vocab: DataFrame, budget: int) -> DataFrame:
    """``vocab`` with in_memory: the commonest words whose rows take ``budget`` bytes, all words of a count or none.

    The sum runs over distinct counts, not over words.
    """
    own = F.octet_length("term") + ROW_BYTES
    by_count = vocab.groupBy("cf").agg(F.sum(own).alias("__bytes"))
    so_far = F.sum("__bytes").over(Window.orderBy(F.col("cf").desc()))
    kept_counts = by_count.select("cf", (so_far <= budget).alias("in_memory"))
    return vocab.join(kept_counts, "cf")


_BUDGET = ", bc as (select cf, sum(strlen(term) + 13) as b from vocab group by cf), bk as (select cf, sum(b) over (order by cf desc) <= {0} as in_memory from bc)"


@query("vocab_budget", " union all ".join(f"select cast({m} as bigint) as budget, * from (" + one("R-CONV", R.POST + R.VOCAB + _BUDGET.format(m), "select in_memory, count(*) as words, cast(sum(strlen(term) + 13) as bigint) as nbytes, cast(sum(cf) as bigint) as occurrences, cast(sum(cf * case when in_memory then 1 else 2 end) as bigint) as accesses from vocab join bk using (cf) group by in_memory") + ")" for m in (0, BUDGET, 1 << 40)))
def vocab_budget(spark, sf_dir):
    """Words held in memory within a budget and the others on disc; accesses when each occurrence is asked for once."""
    vocab, parts = kept(I.vocabulary(postings_of(spark, sf_dir, "R-CONV")), "vocab"), []
    for m in (0, BUDGET, 1 << 40):
        v = within_budget(vocab, m)
        row = v.groupBy("in_memory").agg(F.count("*").alias("words"), F.sum(F.octet_length("term") + ROW_BYTES).cast("bigint").alias("nbytes"), F.sum("cf").alias("occurrences"), F.sum(F.col("cf") * F.when(F.col("in_memory"), 1).otherwise(2)).alias("accesses"))
        parts.append(row.select(F.lit(m).cast("bigint").alias("budget"), "*"))
    return reduce(DataFrame.union, parts)


def front_coded(vocab: DataFrame) -> DataFrame:
    """(lead, term, shared, suffix): words in order within those of the same first letter, each without the letters that it shares with the one before."""
    lead = F.substring("term", 1, 1)
    before = F.coalesce(F.lag("term").over(Window.partitionBy("lead").orderBy(F.col("term").cast("binary"))), F.lit(""))
    rows = vocab.select("term", lead.alias("lead")).withColumn("before", before)
    same = F.transform(F.sequence(F.lit(1), F.greatest(F.least(F.length("term"), F.length("before")), F.lit(1))), lambda i: F.substring("term", F.lit(1), i) == F.substring("before", F.lit(1), i))
    # Prefixes agree up to a point and then no more, so that counting those that agree finds it.
    shared = F.when(F.length("before") == 0, 0).otherwise(F.size(F.filter(same, lambda x: x)))
    return rows.withColumn("shared", shared).select("lead", "term", "shared", F.expr("substring(term, shared + 1)").alias("suffix"))


@query("vocab_front_coded", one("R-CONV", R.POST + R.VOCAB + ", fw as (select term, coalesce(lag(encode(term)) over (partition by substr(term, 1, 1) order by encode(term)), encode('')) as eb, coalesce(lag(term) over (partition by substr(term, 1, 1) order by encode(term)), '') as before from vocab), fs as (select term, cast(len(list_filter(range(1, 1 + least(length(term), length(before))), lambda i: substr(term, 1, i) = substr(before, 1, i))) as integer) as shared from fw)", "select term, shared, substr(term, shared + 1) as suffix from fs"))
def vocab_front_coded(spark, sf_dir):
    return front_coded(I.vocabulary(postings_of(spark, sf_dir, "R-CONV"))).select("term", "shared", "suffix")


@query("vocab_front_coded_bytes", over(SIZED, R.POST + R.VOCAB + ", fw as (select term, coalesce(lag(term) over (partition by substr(term, 1, 1) order by encode(term)), '') as before from vocab), fs as (select term, len(list_filter(range(1, 1 + least(length(term), length(before))), lambda i: substr(term, 1, i) = substr(before, 1, i))) as shared from fw)", "select count(*) as words, cast(sum(strlen(term)) as bigint) as string_bytes, cast(sum(strlen(substr(term, cast(shared as integer) + 1)) + 1) as bigint) as coded_bytes from fs"))
@each_collection(*SIZED)
def vocab_front_coded_bytes(spark, sf_dir, kind):
    """Bytes of the words' strings, and of their suffixes with a byte for what is shared."""
    coded = front_coded(I.vocabulary(postings_of(spark, sf_dir, kind)))
    return coded.agg(F.count("*").alias("words"), F.sum(F.octet_length("term")).cast("bigint").alias("string_bytes"), F.sum(F.octet_length("suffix") + 1).cast("bigint").alias("coded_bytes"))


@query("vocab_growth", " union all ".join(f"select cast({k} as bigint) as tenth, * from (" + one("R-DOC", "", f"select count(*) as words, count(distinct term) as terms from tok, nrec where rec <= n * {k} // 10") + ")" for k in (1, 2, 5, 10)))
def vocab_growth(spark, sf_dir):
    """Distinct words against occurrences as the collection grows: the first tenths of its records."""
    first = toks(spark, sf_dir, "R-DOC").groupBy("term").agg(F.min("rec").alias("first"))
    every, n, parts = toks(spark, sf_dir, "R-DOC"), n_records(spark, sf_dir, "R-DOC"), []
    for k in (1, 2, 5, 10):
        edge = C.div(F.col("n") * k, F.lit(10))
        words = every.crossJoin(F.broadcast(n)).filter(F.col("rec") <= edge).agg(F.count("*").alias("words"))
        terms = first.crossJoin(F.broadcast(n)).filter(F.col("first") <= edge).agg(F.count("*").alias("terms"))
        parts.append(words.crossJoin(terms).select(F.lit(k).cast("bigint").alias("tenth"), "words", "terms"))
    return reduce(DataFrame.union, parts)


@query("capabilities", "select * from (values ('record entries', true, false, false, false, true, 'gaps'), ('entries with frequencies', true, true, false, false, true, 'gaps, counts'), ('entries with positions', true, true, true, true, true, 'gaps, counts, positions'), ('word-level entries', true, true, true, true, true, 'places'), ('word slices', true, false, false, false, false, 'bits'), ('pair slices', true, false, true, false, false, 'bits'), ('full scan', true, true, true, true, false, 'none')) t(form, conjunction, ranking, sequence, proximity, exact, holds)")
def capabilities(spark, sf_dir):
    """What each form answers: a signature holds neither counts nor positions, and leaves false matches."""
    from packdex.operators.capabilities import FORMS

    return spark.createDataFrame([(f.form, f.conjunction, f.ranking, f.sequence, f.proximity, f.exact, f.holds) for f in FORMS], "form string, conjunction boolean, ranking boolean, sequence boolean, proximity boolean, exact boolean, holds string")


# --- measures ----------------------------------------------------------------


@query("bits_per_posting", over(SIZED, R.GAPS + SCALE, f"select count(*) as n_post, ((select {_BODY} from gap join sc using (term)) + (select {big('sum(' + R.gamma('q') + ')')} from sc) + {big('sum(' + R.gamma('f') + ')')}) * 1000 // count(*) as milli_bits from gap"))
@each_collection(*SIZED)
def bits_per_posting(spark, sf_dir, kind):
    gaps = gaps_of(spark, sf_dir, kind)
    row = L.scaled_bits(gaps, n_records(spark, sf_dir, kind), ["term", "seg"]).crossJoin(gaps.agg(F.count("*").alias("n_post"), L.total("freq", C.bits_gamma("f"))))
    return row.select("n_post", C.div((F.col("body") + F.col("parameters") + F.col("freq")) * 1000, F.col("n_post")).alias("milli_bits"))


_ENTRY = R.GAPS + SCALE + f", ent as (select term, count(*) as n_post, cast(sum(f) as bigint) as cf, cast(sum({R.scaled('gap', 'b')}) + any_value({R.gamma('q')}) as bigint) as nbits from gap join sc using (term) group by term)"


def entry_bits(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(term, n_post, cf, nbits) of record-level entries under the scaled vector."""
    gaps = gaps_of(spark, sf_dir, kind)
    m = L.medians(gaps, ["term"]).select("term", "median").crossJoin(F.broadcast(n_records(spark, sf_dir, kind))).select("term", C.quantise_b("n", "median").alias("b"), C.scale_quotient("n", "median").alias("q"))
    return gaps.join(m, "term").groupBy("term").agg(F.count("*").alias("n_post"), F.sum("f").cast("bigint").alias("cf"), (F.sum(C.bits_scaled("gap", "b")) + C.bits_gamma(F.max("q"))).cast("bigint").alias("nbits"))


@query("entry_sizes", over(SIZED, _ENTRY, "select count(*) as entries, sum((nbits + 7) // 8) * 1000 // count(*) as mean_milli_bytes, max((nbits + 7) // 8) as longest, quantile_disc((nbits + 7) // 8, 0.5) as median from ent").replace("sum((nbits + 7) // 8) * 1000", "cast(sum((nbits + 7) // 8) as bigint) * 1000"))
@each_collection(*SIZED)
def entry_sizes(spark, sf_dir, kind):
    size = entry_bits(spark, sf_dir, kind).select(C.div(F.col("nbits") + 7, 8).alias("b"))
    return size.agg(F.count("*").alias("entries"), C.div(F.sum("b") * 1000, F.count("*")).alias("mean_milli_bytes"), F.max("b").alias("longest"), F.expr("percentile_disc(0.5) within group (order by b)").cast("bigint").alias("median"))


@query("common_word_share", over(SIZED, _ENTRY, "select cast(sum(nbits) filter (where k <= 5) as bigint) as top_bits, cast(sum(nbits) as bigint) as all_bits, cast(sum(nbits) filter (where k <= 5) as bigint) * 10000 // cast(sum(nbits) as bigint) as share_x100 from (select *, row_number() over (order by cf desc, term) as k from ent)"))
@each_collection(*SIZED)
def common_word_share(spark, sf_dir, kind):
    entries = entry_bits(spark, sf_dir, kind)
    top = entries.orderBy(F.col("cf").desc(), "term").limit(5).agg(F.sum("nbits").alias("top_bits"))
    return top.crossJoin(entries.agg(F.sum("nbits").alias("all_bits"))).select("top_bits", "all_bits", C.div(F.col("top_bits") * 10000, F.col("all_bits")).alias("share_x100"))


@query("entry_growth", over(("R-P88",), _ENTRY + R.POSGAPS, f", x as (select term from ent order by cf desc, term limit 5) select term, nbits as record_bits, cast(nbits + (select sum({R.gamma('f')}) from gap g where g.term = e.term) + (select sum({R.delta('gap')}) from pg where pg.term = e.term) as bigint) as position_bits from ent e where term in (select term from x)".replace(", x as (select term from ent order by cf desc, term limit 5) select", "select").replace("(select term from x)", "(select term from ent order by cf desc, term limit 5)")))
@each_collection("R-P88")
def entry_growth(spark, sf_dir, kind):
    t = toks(spark, sf_dir, kind)
    top = F.broadcast(entry_bits(spark, sf_dir, kind).orderBy(F.col("cf").desc(), "term").limit(5).select("term", "nbits"))
    freq = I.invert(t.join(top, "term", "left_semi"), "freq").groupBy("term").agg(F.sum(C.bits_gamma("f")).alias("fb"))
    pos = L.position_gaps(t.join(top, "term", "left_semi")).groupBy("term").agg(F.sum(C.bits_delta("gap")).alias("pb"))
    return top.join(freq, "term").join(pos, "term").select("term", F.col("nbits").alias("record_bits"), (F.col("nbits") + F.col("fb") + F.col("pb")).alias("position_bits"))


_SAVE = f"select {{0}} as variant, count(*) as n_post, {big('sum(' + R.delta('gap') + ')')} as record_bits, {big('sum(' + R.gamma('f') + ')')} as freq_bits"


def _variant_sql(name: str, tok: str) -> str:
    post = f"select term, rec, count(*) as f from ({tok}) group by term, rec"
    gap = f"select term, f, rec - coalesce(lag(rec) over (partition by term order by rec), 0) as gap from ({post})"
    pos = f"select pos - coalesce(lag(pos) over (partition by term, rec order by pos), 0) as gap from ({tok})"
    return _SAVE.format(f"'{name}'") + f", (select {big('sum(' + R.delta('gap') + ')')} from ({pos})) as position_bits from ({gap})"


_STOP = ", stop as (select term from tok group by term order by count(*) desc, term limit 10)"


@query("fold_stop_savings", over(("R-P88",), _STOP, " union all ".join([_variant_sql("kept", "select * from tok"), _variant_sql("folded", "select rec, pos, lower(term) as term from tok"), _variant_sql("stopped", "select * from tok where term not in (select term from stop)")])))
@each_collection("R-P88")
def fold_stop_savings(spark, sf_dir, kind):
    records = recs(spark, sf_dir, kind)
    plain = tokens(records)
    stop = plain.groupBy("term").agg(F.count("*").alias("cf")).orderBy(F.col("cf").desc(), "term").limit(10)
    parts = []
    for name, t in (("kept", plain), ("folded", tokens(records, "fold")), ("stopped", tokens(records, stop=stop))):
        gaps = L.gaps_of(t).agg(F.count("*").alias("n_post"), L.total("record_bits", C.bits_delta("gap")), L.total("freq_bits", C.bits_gamma("f")))
        parts.append(gaps.crossJoin(L.position_gaps(t).agg(L.total("position_bits", C.bits_delta("gap")))).select(F.lit(name).alias("variant"), "*"))
    return reduce(DataFrame.union, parts)


@query("suppress_common_positions", over(("R-DOC", "R-P88"), R.POSGAPS + ", top as (select term from tok group by term order by count(*) desc, term limit 5)", f"select {big('sum(' + R.delta('gap') + ')')} as all_bits, {big('sum(' + R.delta('gap') + ') filter (where term not in (select term from top))')} as kept_bits, cast(count(*) filter (where term in (select term from top)) as bigint) as dropped from pg"))
@each_collection("R-DOC", "R-P88")
def suppress_common_positions(spark, sf_dir, kind):
    t = toks(spark, sf_dir, kind)
    top = t.groupBy("term").agg(F.count("*").alias("cf")).orderBy(F.col("cf").desc(), "term").limit(5).select("term", F.lit(True).alias("common"))
    gaps = place_gaps(spark, sf_dir, kind).join(F.broadcast(top), "term", "left")
    return gaps.agg(L.total("all_bits", C.bits_delta("gap")), L.total("kept_bits", F.when(F.col("common").isNull(), C.bits_delta("gap"))), F.count("common").alias("dropped"))


@query(
    "order_ablation",
    "with recursive "
    + R.tokens_sql("R-DOC")
    + ", p as (select distinct term, rec from tok), m as (select doc_id + 1 as rec, doc_id, lang, source from documents), o as (select 'natural' as how, rec, row_number() over (order by doc_id) as new_rec from m union all select 'clustered', rec, row_number() over (order by lang || chr(1) || source, doc_id) from m union all select 'random', rec, row_number() over (order by md5(cast(doc_id as varchar))) from m)"
    + f", g as (select how, term, new_rec - coalesce(lag(new_rec) over (partition by how, term order by new_rec), 0) as gap from p join o using (rec)), os as (select how, term, greatest(n // quantile_disc(gap, 0.5), 1) as q, greatest(n // greatest(n // quantile_disc(gap, 0.5), 1), 1) as b from g, nrec group by how, term, n), ob as (select how, {big('sum(' + R.scaled('gap', 'b') + ')')} as body from g join os using (how, term) group by how), oq as (select how, {big('sum(' + R.gamma('q') + ')')} as sent from os group by how) select how, {big('sum(' + R.gamma('gap') + ')')} as gamma, {big('sum(' + R.delta('gap') + ')')} as delta, any_value(body + sent) as scaled from g join ob using (how) join oq using (how) group by how",
)
def order_ablation(spark, sf_dir):
    records = recs(spark, sf_dir, "R-DOC")
    extra = read(spark, sf_dir, "documents", "doc_id", "lang", "source").withColumnRenamed("doc_id", "src_id")
    posts, n, parts = postings_of(spark, sf_dir, "R-DOC").select("term", "rec"), records.agg(F.count("*").alias("n")), []
    for how in ("natural", "clustered", "random"):
        moved = posts.join(record_order(records, extra, how), "rec").select("term", F.col("new_rec").alias("rec"))
        gaps = kept(I.split_gaps(moved, ["term"], "rec"), "gaps")
        scaled = L.scaled_bits(gaps, n, ["term"]).select((F.col("body") + F.col("parameters")).alias("scaled"))
        parts.append(gaps.agg(L.total("gamma", C.bits_gamma("gap")), L.total("delta", C.bits_delta("gap"))).crossJoin(scaled).select(F.lit(how).alias("how"), "*"))
    return reduce(DataFrame.union, parts)


def _entropy_sql(table: str, value: str) -> str:
    return f"(select cast(round(sum(-n * ln(n / t) / ln(2.0))) as bigint) from (select cast(count(*) as double) as n, cast(sum(count(*)) over () as double) as t from {table} group by {value}))"


@query("entropy_bounds", over(SIZED, R.GAPS, f"select {_entropy_sql('gap', 'gap')} as gap_bits, {_entropy_sql('gap', 'f')} as freq_bits, {_entropy_sql('gap', R.flog2('gap'))} as selector_bits"))
@each_collection(*SIZED)
def entropy_bounds(spark, sf_dir, kind):
    gaps = gaps_of(spark, sf_dir, kind).withColumn("k", C.flog2("gap"))
    n = gaps.agg(F.count("*").alias("t"))
    parts = [gaps.groupBy(c).agg(F.count("*").alias("n")).crossJoin(F.broadcast(n)).agg(F.round(F.sum(C.entropy_bits("n", "t"))).cast("bigint").alias(to)) for c, to in (("gap", "gap_bits"), ("f", "freq_bits"), ("k", "selector_bits"))]
    return reduce(DataFrame.crossJoin, parts)


@query("freq_profile", over(SIZED, R.POST, "select count(*) as n_post, count(*) filter (where f = 1) as ones, cast(sum(f) as bigint) * 1000 // count(*) as mean_milli from post"))
@each_collection(*SIZED)
def freq_profile(spark, sf_dir, kind):
    return postings_of(spark, sf_dir, kind).agg(F.count("*").alias("n_post"), F.count_if(F.col("f") == 1).alias("ones"), C.div(F.sum("f") * 1000, F.count("*")).alias("mean_milli"))


@query("text_plus_index", over(("R-DOC",), R.GAPS + SCALE, f"select {_entropy_sql('tok', 'term')} as word_bits, {_entropy_sql('''(select unnest(regexp_split_to_array(text, '[\\p{L}\\p{N}]+')) as sep from src)'''.replace(chr(92)*2, chr(92)), 'sep')} as separator_bits, (select {_BODY} from gap join sc using (term)) + (select {big('sum(' + R.gamma('q') + ')')} from sc) as index_bits, n_bytes from byt"))
@each_collection("R-DOC")
def text_plus_index(spark, sf_dir, kind):
    """Bits of a zero-order model of words and separators, and of a record-level index."""
    words, seps = toks(spark, sf_dir, kind), recs(spark, sf_dir, kind).filter("text is not null").select(F.explode(F.split("text", r"[\p{L}\p{N}]+")).alias("sep"))
    parts = []
    for rows, col, to in ((words, "term", "word_bits"), (seps, "sep", "separator_bits")):
        counts = rows.groupBy(col).agg(F.count("*").alias("n"))
        parts.append(counts.crossJoin(F.broadcast(rows.agg(F.count("*").alias("t")))).agg(F.round(F.sum(C.entropy_bits("n", "t"))).cast("bigint").alias(to)))
    index = L.scaled_bits(gaps_of(spark, sf_dir, kind), n_records(spark, sf_dir, kind), ["term", "seg"]).select((F.col("body") + F.col("parameters")).alias("index_bits"))
    return reduce(DataFrame.crossJoin, [*parts, index, text_bytes(spark, sf_dir, kind)])
