"""An index on disc: entries, vocabulary, record lengths and records as Parquet, with a directory of what each file holds."""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterable
from dataclasses import dataclass, replace
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from packdex.functions.payloads import SPECS
from packdex.functions.selector import fit_selector
from packdex.operators import entries as E
from packdex.operators.invert import cumulative_lengths, posting_gaps, record_lengths
from packdex.operators.records import records_from, tokens
from packdex.sources.storage import exists, fresh_path
from packdex.sources.tables import ENTRIES

#: Words of a query set up to which its files are picked by name and its words pushed to the scan.
PUSHED_WORDS = 2_000
#: Files of entries up to which the directory is held on the driver.
DIRECTORY_FILES = 100_000
#: Bytes of a row group: what a query of one word reads at least.
GROUP_BYTES = 1 << 20

_MANIFEST = StructType([StructField("n_records", LongType()), StructField("n_words", LongType()), StructField("shift", LongType()), StructField("code", StringType()), StructField("pos_code", StringType()), StructField("selector", StringType()), StructField("suppressed", StringType())])


@dataclass(frozen=True)
class StoredIndex:
    """An opened index. Tables are read when a query asks for them, and only the files and columns that it needs."""

    spark: SparkSession
    path: str
    n_records: int
    n_words: int
    shift: int
    code: str
    pos_code: str
    selector: dict[int, str] | None = None
    #: Common words without positions.
    suppressed: tuple[str, ...] = ()
    #: Records that were deleted after the index was written, or None.
    tombstones: DataFrame | None = None

    @cached_property
    def entries(self) -> DataFrame:
        return self.spark.read.schema(ENTRIES).parquet(f"{self.path}/entries")

    @cached_property
    def vocab(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/vocab")

    @cached_property
    def lengths(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/lengths")

    @cached_property
    def records(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/records")

    @cached_property
    def files(self) -> DataFrame:
        """(file, first_term, last_term, first_seg, last_seg): the directory, a row for each file of entries."""
        return self.spark.read.parquet(f"{self.path}/files")

    def without(self, tombstones: DataFrame) -> StoredIndex:
        """The same index, of whose postings those of the records in ``tombstones`` (rec) are left out as they are read."""
        return replace(self, tombstones=tombstones)

    @cached_property
    def pushed(self) -> int:
        """Rows of a query set up to which it is resolved on the driver."""
        return PUSHED_WORDS

    @cached_property
    def _directory(self) -> list | None:
        """The directory on the driver, if its files are few enough."""
        rows = self.files.limit(DIRECTORY_FILES + 1).collect()
        return rows if len(rows) <= DIRECTORY_FILES else None

    def entries_for(self, terms: Iterable[str]) -> DataFrame:
        """The entries of a few terms, which are looked up in the directory and pushed to the scan."""
        known = sorted(set(terms))
        if not known:
            return self.entries.filter("false")
        if self._directory is not None:
            paths = [r.file for r in self._directory if (k := bisect_left(known, r.first_term)) < len(known) and known[k] <= r.last_term]
        else:
            held = F.exists(F.array(*map(F.lit, known)), lambda w: (w >= F.col("first_term")) & (w <= F.col("last_term")))
            paths = [r.file for r in self.files.filter(held).select("file").collect()]
        if not paths:
            return self.entries.filter("false")
        return self.spark.read.schema(ENTRIES).parquet(*paths).filter(F.col("term").isin(known))

    def entries_of(self, words: DataFrame) -> DataFrame:
        """The entries of the terms in ``words``: by name if they are few, by a join otherwise."""
        asked = words.select("term").distinct()
        known = [r.term for r in asked.limit(PUSHED_WORDS + 1).collect()]
        return self.entries.join(asked, "term", "left_semi") if len(known) > PUSHED_WORDS else self.entries_for(known)

    def decoded(self, entries: DataFrame, positions: bool = False, freq: bool = True, keep: tuple[str, ...] = ()) -> DataFrame:
        found = E.decode(entries, freq, positions, self.shift, self.selector, keep)
        return found if self.tombstones is None else found.join(self.tombstones, "rec", "left_anti").select(*found.columns)

    def postings_of(self, words: DataFrame, positions: bool = False, freq: bool = True) -> DataFrame:
        return self.decoded(self.entries_of(words), positions, freq)

    @cached_property
    def postings(self) -> DataFrame:
        """All postings: a scan of the whole index."""
        return self.decoded(self.entries)

    def places_of(self, words: DataFrame) -> DataFrame:
        """(rec, pos, term) of all occurrences of the words."""
        return self.postings_of(words, positions=True).select("rec", F.explode("positions").alias("pos"), "term")

    @cached_property
    def spans(self) -> DataFrame:
        """(rec, start_gpos, end_gpos) of the word-level form."""
        self._word_level()
        return self.spark.read.parquet(f"{self.path}/spans")

    def word_places_of(self, words: DataFrame) -> DataFrame:
        """(term, gpos): places of the words in the sequence of all words, from the word-level form."""
        self._word_level()
        found = self.spark.read.schema(ENTRIES).parquet(f"{self.path}/word_entries").join(F.broadcast(words.select("term").distinct()), "term", "left_semi")
        return E.decode(found, False, False, self.shift if self.shift >= 40 else self.shift + 6).select("term", F.col("rec").alias("gpos"))

    def _word_level(self) -> None:
        if not exists(self.spark, f"{self.path}/word_entries/_SUCCESS"):
            write_word_level(self)

    def fetch(self, recs: DataFrame) -> DataFrame:
        """``recs`` (rec, ...) with the records' stored text."""
        return recs.join(self.records.select("rec", "text"), "rec")


def write_index(records: DataFrame, path: str, code: str = "scaled", pos_code: str = "delta", shift: int = E.SEGMENT_SHIFT, parts: int | None = None, suppress: int = 0) -> StoredIndex:
    """Writes the index of ``records`` (rec, text, ...) to ``path`` and opens it.

    Records go first, in order of their numbers, and are tokenised from there. One exchange deals the words by ranges of
    (term, segment); entries are packed as its sorted output streams by. What a file holds is read from its entries, which
    are far smaller than the text. The ``suppress`` commonest words are indexed without positions.
    """
    spark = records.sparkSession
    parts = parts or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    records.repartitionByRange(parts, "rec").sortWithinPartitions("rec").write.option("parquet.block.size", GROUP_BYTES).parquet(f"{path}/records")
    words = tokens(spark.read.parquet(f"{path}/records"))
    n_records = spark.read.parquet(f"{path}/records").count()
    record_lengths(words).repartitionByRange(parts, "rec").sortWithinPartitions("rec").write.parquet(f"{path}/lengths")
    postings = E.postings_by_segment(words, shift, parts)
    selector = fit_selector(posting_gaps(postings.select("term", "rec"), shift), largest=max(1, n_records)) if SPECS[code].needs_collection_stats else None
    places = n_records if shift >= 40 else min(n_records, 1 << shift)
    common = words.groupBy("term").agg(F.count("*").alias("cf")).orderBy(F.col("cf").desc(), "term").limit(suppress)
    bare = tuple(r.term for r in common.collect()) if suppress else ()
    out = E.encode(postings, places, code, pos_code, shift, selector, bare)
    out.write.option("parquet.block.size", GROUP_BYTES).option("parquet.bloom.filter.enabled#term", "true").parquet(f"{path}/entries")
    written = spark.read.schema(ENTRIES).parquet(f"{path}/entries")
    nbytes = F.octet_length("p_rec") + F.octet_length("p_freq") + F.coalesce(F.octet_length("p_pos"), F.lit(0))
    written.groupBy("term").agg(F.sum("n_post").alias("f_t"), F.sum("n_occ").alias("cf"), F.sum(nbytes).alias("entry_bytes")).repartitionByRange(parts, "term").sortWithinPartitions("term").write.parquet(f"{path}/vocab")
    held = written.select("term", "seg", F.col("_metadata.file_path").alias("file")).groupBy("file")
    held.agg(F.min("term").alias("first_term"), F.max("term").alias("last_term"), F.min("seg").alias("first_seg"), F.max("seg").alias("last_seg")).coalesce(1).write.parquet(f"{path}/files")
    n_words = spark.read.parquet(f"{path}/lengths").agg(F.coalesce(F.sum("n_words"), F.lit(0))).first()[0]
    coded = ",".join(f"{s}:{c}" for s, c in sorted(selector.items())) if selector else None
    spark.createDataFrame([(n_records, n_words, shift, code, pos_code, coded, " ".join(bare))], _MANIFEST).coalesce(1).write.json(f"{path}/manifest")
    return open_index(spark, path)


def write_word_level(index: StoredIndex) -> None:
    """Adds the word-level form: entries of places in the sequence of all words, and the places of each record."""
    spans = cumulative_lengths(index.lengths)
    spans.repartitionByRange("rec").sortWithinPartitions("rec").write.parquet(f"{index.path}/spans")
    held = index.spark.read.parquet(f"{index.path}/spans")
    shift = index.shift if index.shift >= 40 else index.shift + 6
    places = tokens(index.records).join(held, "rec").select("term", (F.col("start_gpos") + F.col("pos") - 1).alias("rec"))
    parts = max(1, int(index.spark.conf.get("spark.sql.shuffle.partitions")))
    placed = places.withColumn("seg", E.segment("rec", shift)).repartitionByRange(parts, "term", "seg").sortWithinPartitions("term", "seg", "rec")
    rows = placed.select("term", "seg", "rec", F.lit(1).alias("f"), F.lit(None).cast("array<int>").alias("positions"))
    n = index.n_words if shift >= 40 else min(index.n_words, 1 << shift)
    E.encode(rows, n, index.code if index.code != "selector" else "delta", "none", shift).write.option("parquet.block.size", GROUP_BYTES).parquet(f"{index.path}/word_entries")


def open_index(spark: SparkSession, path: str) -> StoredIndex:
    m = spark.read.schema(_MANIFEST).json(f"{path}/manifest").first()
    selector = {int(s): c for s, c in (x.split(":") for x in m.selector.split(","))} if m.selector else None
    return StoredIndex(spark, path, m.n_records, m.n_words, m["shift"], m.code, m.pos_code, selector, tuple((m.suppressed or "").split()))


_OPEN: dict[tuple, StoredIndex] = {}


def index_of(spark: SparkSession, sf_dir: str, kind: str, **how) -> StoredIndex:
    """The index of a collection of the given tables: written on first use in a session, then opened."""
    key = (spark.sparkContext.applicationId, sf_dir, kind, *sorted(how.items()))
    if key not in _OPEN or not exists(spark, _OPEN[key].path):
        _OPEN[key] = write_index(records_from(spark, sf_dir, kind), fresh_path(spark, f"index-{kind}"), **how)
    return _OPEN[key]
