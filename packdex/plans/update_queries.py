"""Registered queries of updates, blocks and streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.functions import codes as C
from packdex.operators import blocks as B
from packdex.operators import invert as I
from packdex.operators.search import union_all
from packdex.plans import registry as R
from packdex.plans.registry import big, one, query
from packdex.plans.size_queries import gaps_of, postings_of, recs, toks
from packdex.sources.live_index import LiveIndex
from packdex.sources.storage import fresh_path, kept
from packdex.sources.tables import read
from packdex.streaming import ingest as T

KIND = "R-P88"

# --- updates -----------------------------------------------------------------


def _rows(postings: DataFrame) -> DataFrame:
    return postings.select("term", "rec", F.col("f").cast("bigint").alias("f"))


def in_batches(spark, sf_dir, kind: str, parts: int = 3) -> LiveIndex:
    """A live index of a collection whose records came in so many batches, in order of their numbers."""
    records = recs(spark, sf_dir, kind)
    n, live = records.count(), LiveIndex(spark, fresh_path(spark, "live"))
    for k in range(parts):
        live.apply(records.filter((F.col("rec") > n * k // parts) & (F.col("rec") <= n * (k + 1) // parts)), batch_id=k)
    return live


@query("insert_equals_rebuild", one("R-CONV", R.POST, "select term, rec, f from post"))
def insert_equals_rebuild(spark, sf_dir):
    """Postings of an index whose records came in batch by batch; a batch that comes again changes nothing."""
    live = in_batches(spark, sf_dir, "R-CONV")
    live.apply(live.records(), batch_id=2)
    return _rows(LiveIndex.open(spark, live.path).postings())


@query("delete_equals_rebuild", one("R-CONV", "", "select term, count(distinct rec) as f_t, count(*) as cf from tok where rec % 7 <> 0 group by term"))
def delete_equals_rebuild(spark, sf_dir):
    """The vocabulary over what tombstones leave."""
    live = in_batches(spark, sf_dir, "R-CONV", 2)
    live.apply(deleted=live.records().filter("rec % 7 = 0").select("rec"))
    return live.vocab()


_CHANGED = ", ch as (select doc_id, case when (doc_id + 1) % 11 = 0 then coalesce((select text from documents e where e.doc_id = d.doc_id + 1), text) else text end as text from documents d), ct as (select doc_id, unnest(regexp_extract_all(text, '[\\p{L}\\p{N}]+')) as term from ch)".replace("\\\\", "\\")


def changed(spark, sf_dir) -> LiveIndex:
    """The index of whole documents, of which each eleventh then takes the text of the next, under a new number."""
    records = recs(spark, sf_dir, "R-DOC")
    live = LiveIndex(spark, fresh_path(spark, "live"))
    live.apply(records)
    hit = records.filter("rec % 11 = 0").select("rec", "src_id", F.col("text").alias("own"))
    after = records.select((F.col("src_id") - 1).alias("src_id"), F.col("text").alias("next"))
    new = hit.join(after, "src_id", "left").select((F.col("rec") + (live.next_rec - 1)).alias("rec"), "src_id", F.coalesce("next", "own").alias("text"))
    live.apply(new, hit.select("rec"))
    return live


@query("change_equals_rebuild", one("R-DOC", _CHANGED, "select term, count(distinct doc_id) as f_t, count(*) as cf from ct group by term"))
def change_equals_rebuild(spark, sf_dir):
    return changed(spark, sf_dir).vocab()


@query("compaction", one("R-DOC", _CHANGED, "select doc_id, term, count(*) as f from ct group by doc_id, term"))
def compaction(spark, sf_dir):
    """Postings by document after changes and the rewriting of all segments as one."""
    live = changed(spark, sf_dir)
    live.compact()
    held = live.records().select("rec", F.col("src_id").alias("doc_id"))
    return _rows(live.postings()).join(held, "rec").select("doc_id", "term", "f")


# --- blocks ------------------------------------------------------------------

_BYTES = R.GAPS + f", ent as (select term, ({big('sum(' + R.delta('gap') + ')')} + 7) // 8 as nbytes from gap group by term)"
BLOCK = 512


def entry_bytes(spark, sf_dir, kind: str) -> DataFrame:
    """(term, nbytes) of record-level entries in delta."""
    return gaps_of(spark, sf_dir, kind).groupBy("term").agg(C.div(F.sum(C.bits_delta("gap")) + 7, F.lit(8)).alias("nbytes"))


@query("block_pack", one(KIND, _BYTES, f"select term, shard, block_no, off from (with recursive o as (select term, nbytes + {B.DIRECTORY} as size, cast('0x' || substr(md5(term), 1, 2) as integer) as shard from ent where nbytes + {B.DIRECTORY} <= {BLOCK}), s as (select *, row_number() over (partition by shard order by term) as i from o), w as (select term, shard, i, cast(0 as bigint) as block_no, cast(0 as bigint) as off, cast(size as bigint) as used from s where i = 1 union all select s.term, s.shard, s.i, case when w.used + s.size > {BLOCK} then w.block_no + 1 else w.block_no end, case when w.used + s.size > {BLOCK} then 0 else w.used end, case when w.used + s.size > {BLOCK} then s.size else w.used + s.size end from w join s on s.shard = w.shard and s.i = w.i + 1) select * from w)"))
def block_pack(spark, sf_dir):
    """Entries put into blocks one after the other, in order of words within shards."""
    return B.pack(entry_bytes(spark, sf_dir, KIND), BLOCK)


@query("block_oversize", " union all ".join(f"select cast({b} as bigint) as block_bytes, * from (" + one(KIND, _BYTES, f"select count(*) as entries, cast(coalesce(sum(nbytes), 0) as bigint) as nbytes from ent where nbytes + {B.DIRECTORY} > {b}") + ")" for b in (64, 256, 1024)))
def block_oversize(spark, sf_dir):
    """Entries that no block of a size can hold, and their bytes."""
    ent = kept(entry_bytes(spark, sf_dir, KIND), "entries")
    return union_all([ent.filter(F.col("nbytes") + B.DIRECTORY > b).agg(F.count("*").alias("entries"), F.coalesce(F.sum("nbytes"), F.lit(0)).alias("nbytes")).select(F.lit(b).cast("bigint").alias("block_bytes"), "*") for b in (64, 256, 1024)])


#: Blocks and tolerances of the sweep; the words of a shard are few here, so that blocks are small.
SETTINGS = tuple((b, t, last) for b in (512, 1024, 2048) for t in (0.0, 0.02, 0.1) for last in (True, False))


@query("block_utilisation")
def block_utilisation(spark, sf_dir):
    """Use of blocks, free lists and accesses as entries grow by batches of 100 records, by block size, tolerance and buffering."""
    sizes = kept(B.sizes_by_batch(gaps_of(spark, sf_dir, KIND), 100), "sizes")
    return B.simulate(sizes, SETTINGS, shards=16)


@query("move_bytes", one(KIND, R.POST, "select cast(b as bigint) as block_bytes, cast(k as bigint) as batch, count(distinct (term, (rec - 1) // k)) as updates, count(distinct (term, (rec - 1) // k)) * (b // 2) as moved from post, (values (1024), (32768), (65536)) x(b), (values (1), (100)) y(k) group by b, k"))
def move_bytes(spark, sf_dir):
    """Bytes moved in memory when an update moves half a block, by block size and by how records come in."""
    post, parts = postings_of(spark, sf_dir, KIND), []
    for k in (1, 100):
        n = post.select("term", C.div(F.col("rec") - 1, F.lit(k)).alias("b")).distinct().agg(F.count("*").alias("updates"))
        for b in (1024, 32768, 65536):
            parts.append(n.select(F.lit(b).cast("bigint").alias("block_bytes"), F.lit(k).cast("bigint").alias("batch"), "updates", (F.col("updates") * (b // 2)).alias("moved")))
    return union_all(parts)


# --- streams -----------------------------------------------------------------


def event_stream(spark, sf_dir) -> DataFrame:
    """The events as a stream: their time with a zone, as watermarks need it."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    held = fresh_path(spark, "events")
    # In four files by time, as they would have come in.
    rows = spark.read.schema(schema).parquet(f"{sf_dir}/events.parquet")
    rows.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.parquet(held)
    return T.files_of(spark, held, schema, per_trigger=4).withColumn("ts", F.col("ts").cast("timestamp"))


@query("stream_file_sink", "select event_id, user_id, event_type from events")
def stream_file_sink(spark, sf_dir):
    """A file source and a file sink."""
    return T.collected(event_stream(spark, sf_dir).select("event_id", "user_id", "event_type"), "events-out")


@query("stream_ingest", one("R-DOC", R.POST, "select term, rec, f from post"))
def stream_ingest(spark, sf_dir):
    """An index fed by a stream of files of documents, a batch for each file: the postings of one built at once."""
    docs = recs(spark, sf_dir, "R-DOC").select(F.lit("insert").alias("op"), "rec", "text")
    folder = fresh_path(spark, "changes")
    files = docs.repartitionByRange(3, "rec")
    files.write.parquet(folder)
    live = T.ingest(T.files_of(spark, folder, files.schema, per_trigger=1), fresh_path(spark, "streamed"), fresh_path(spark, "offsets"))
    return _rows(live.postings())


def _window_key(name: str, sql: str, window, mode: str = "complete"):
    @query(name, sql)
    def run(spark, sf_dir):
        got = T.collected(event_stream(spark, sf_dir).groupBy(window("ts").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n"), name, mode)
        return got

    return run


_HOUR = "strftime(time_bucket(interval 1 hour, ts), '%Y-%m-%d %H:%M:%S')"
_window_key("stream_tumbling", f"select {_HOUR} as start, event_type, count(*) as n from events group by 1, 2", lambda c: F.window(c, "1 hour"))
_window_key("stream_sliding", "select strftime(s, '%Y-%m-%d %H:%M:%S') as start, event_type, count(*) as n from (select event_type, time_bucket(interval 30 minute, ts) - k * interval 30 minute as s from events, range(0, 2) t(k)) group by 1, 2", lambda c: F.window(c, "1 hour", "30 minutes"))


@query("stream_session", "select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n from (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) as s from (select user_id, ts, case when ts < lag(ts) over (partition by user_id order by ts) + interval 30 minute then 0 else 1 end as new from events)) group by user_id, s")
def stream_session(spark, sf_dir):
    """Bursts of a user's events without a pause of half an hour, in a stream."""
    sessions = event_stream(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return T.collected(sessions.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), "sessions", "complete")


@query("stream_dedup", "select distinct user_id, event_type from events")
def stream_dedup(spark, sf_dir):
    """Repeats dropped as they come, by keys held as state."""
    return T.collected(event_stream(spark, sf_dir).dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type"), "dedup")


@query("stream_static_join", "select n_name, count(*) as n from events join customer on user_id = c_custkey join nation on c_nationkey = n_nationkey group by n_name")
def stream_static_join(spark, sf_dir):
    static = read(spark, sf_dir, "customer", "c_custkey", "c_nationkey").join(F.broadcast(read(spark, sf_dir, "nation", "n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey"))
    met = event_stream(spark, sf_dir).join(static, F.col("user_id") == F.col("c_custkey")).groupBy("n_name").agg(F.count("*").alias("n"))
    return T.collected(met, "static", "complete")


@query("stream_stream_join", "select a.event_id as first_id, b.event_id as next_id from events a join events b on a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 10 minute and a.event_id <> b.event_id")
def stream_stream_join(spark, sf_dir):
    """Two streams that meet by user within ten minutes; watermarks bound what either side holds."""
    ev = event_stream(spark, sf_dir)
    a = ev.select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u"), F.col("ts").alias("at")).withWatermark("at", "1 hour")
    b = ev.select(F.col("event_id").alias("next_id"), F.col("user_id").alias("v"), F.col("ts").alias("then")).withWatermark("then", "1 hour")
    near = F.expr("u = v and then >= at and then <= at + interval 10 minutes and first_id <> next_id")
    return T.collected(a.join(b, near).select("first_id", "next_id"), "pairs")


@query("stream_running_counts", one("R-BENCH", R.POST + R.VOCAB, "select term, f_t from vocab"))
def stream_running_counts(spark, sf_dir):
    """Records of each word so far, held as state over the batches of a stream; the last count of each."""
    folder = fresh_path(spark, "postings")
    rows = I.invert(toks(spark, sf_dir, "R-BENCH"), "record").repartition(2, "rec")
    rows.write.parquet(folder)
    counts, path = T.running_counts(T.files_of(spark, folder, rows.schema, per_trigger=1)), fresh_path(spark, "counts")
    keep = lambda batch, k: batch.write.parquet(f"{path}/{k}")
    counts.writeStream.foreachBatch(keep).outputMode("update").option("checkpointLocation", fresh_path(spark, "counts-state")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("term string, f_t bigint").parquet(f"{path}/*").groupBy("term").agg(F.max("f_t").alias("f_t"))
