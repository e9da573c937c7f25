"""Registered queries of this subpackage: thin compositions of the operators, over whole tables."""

from __future__ import annotations

import uuid

from packdex import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packdex.llm import bitsliced_topk, byte_bpe, fingerprints, language_id, line_dedup, near_dups, packing, quality, token_counts, warc
from packdex.llm.common import held_out, shared_dir, table


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    ranks, pattern = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
    return byte_bpe.encode(table(spark, sf_dir, "documents", "doc_id", "text"), ranks, pattern, with_decoded=True).select(
        "doc_id",
        "n_tokens",
        F.sha2(F.concat_ws(" ", F.col("ids").cast("array<string>")).cast("binary"), 256).alias("ids_sha256"),
        F.sha2(F.col("decoded"), 256).alias("decoded_sha256"),
    )


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    found = language_id.identify(docs, language_id.fit(docs))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", F.size("spans").alias("n_spans"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    model = quality.fit(docs, table(spark, sf_dir, "labels", "doc_id", "quality"))
    return quality.score(docs, model).select("doc_id", held_out().alias("held_out"), "score", "predicted")


def op4_near_dups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dups.near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"), percent=85)


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    cut_texts = packing.pieces(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN)
    return packing.pack(cut_texts).withColumnRenamed("id", "doc_id")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.dedup_lines(table(spark, sf_dir, "documents", "doc_id", "text"))
    return done.select("doc_id", "n_lines", "n_removed", F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256"))


def op7_bitsliced_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    return bitsliced_topk.top_k(vectors, vectors.filter("vec_id % 100 = 0"), k=10)


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{shared_dir(spark).rstrip('/')}/warc-{uuid.uuid4().hex}"
    warc.write_archives(table(spark, sf_dir, "pages", "page_id", "url", "html"), path, least_bytes=0)
    captures = warc.assemble(warc.read_records(spark, path, with_payload=False))
    revisit = F.col("warc_type") == "revisit"
    return captures.select(
        warc.field(F.col("metadata.fields"), "page-id").cast("bigint").alias("page_id"),
        F.when(revisit, F.col("capture.http_length")).otherwise(F.col("capture.payload_bytes")).alias("payload_bytes"),
        F.when(revisit, F.substring_index("capture.claimed_digest", ":", -1)).otherwise(F.col("capture.payload_digest")).alias("payload_digest"),
        F.col("warc_type").alias("record_type"),
        warc.field(F.col("metadata.fields"), "refers-to-page-id").cast("bigint").alias("refers_to"),
    )


def op9_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = fingerprints.compare_with_next(table(spark, sf_dir, "documents", "doc_id", "text"))
    return got.select("doc_id", "n_chars", F.sha2(F.col("edited_text").cast("binary"), 256).alias("edited_sha256"), "fingerprint", "edited_fingerprint", "near_edited", "near_next")


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents", "doc_id", "text"), _tokenizer_assets.path("word_bpe_49k.json"))


QUERIES = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_language_id": op2_language_id,
    "op3_quality": op3_quality,
    "op4_near_dups": op4_near_dups,
    "op5_packing": op5_packing,
    "op6_line_dedup": op6_line_dedup,
    "op7_bitsliced_topk": op7_bitsliced_topk,
    "op8_warc": op8_warc,
    "op9_fingerprints": op9_fingerprints,
    "op10_token_counts": op10_token_counts,
}

#: DuckDB SQL with the same rows.
ORACLES: dict[str, str] = {
    "op7_bitsliced_topk": """
with v as (
    select vec_id, list_transform(embedding, lambda x: cast(floor(1024 * cast(x as double)) as bigint)) as q from embeddings
    where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
), scored as (
    select a.vec_id as query_id, b.vec_id as vec_id, cast(list_sum(list_transform(range(1, len(a.q) + 1), lambda i: a.q[i] * b.q[i])) as bigint) as score
    from v a join v b on a.vec_id <> b.vec_id and len(a.q) = len(b.q) where a.vec_id % 100 = 0
)
select query_id, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) as rank, vec_id, score from scored
qualify row_number() over (partition by query_id order by score desc, vec_id) <= 10
""",
    "op8_warc": """
with p as (select page_id, strlen(coalesce(html, '')) as n, sha1(coalesce(html, '')) as h from pages),
f as (select *, min(page_id) over (partition by h, n) as first_id from p)
select page_id, cast(n as bigint) as payload_bytes,
    array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + cast((cast('0x' || substr(h, 1 + 5 * (i // 4), 5) as bigint) >> (15 - 5 * (i % 4))) & 31 as integer), 1)), '') as payload_digest,
    case when page_id = first_id then 'response' else 'revisit' end as record_type,
    case when page_id <> first_id then first_id end as refers_to
from f
""",
    "op4_near_dups": r"""
with recursive words as (
    select doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents
), sets as (
    select doc_id, case when len(w) = 0 or w is null then [] when len(w) < 5 then [array_to_string(w, ' ')]
        else list_distinct([array_to_string(w[i:i + 4], ' ') for i in range(1, len(w) - 3)]) end as s from words
), shingles as (select doc_id, len(s) as n, unnest(s) as g from sets),
pairs as (
    select a.doc_id as a, b.doc_id as b from shingles a join shingles b on a.g = b.g and a.doc_id <> b.doc_id
    where 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n)
    group by a.doc_id, b.doc_id, a.n, b.n having 100 * count(*) >= 85 * (a.n + b.n - count(*))
), reach as (
    select doc_id as a, doc_id as b from documents
    union
    select r.a, p.b from reach r join pairs p on r.b = p.a
), least_one as (select a, min(b) as c from reach group by a)
select s.doc_id, cast(len(s.s) as bigint) as n_shingles, c as component_id, s.doc_id = c as kept from sets s join least_one on a = s.doc_id
""",
}
