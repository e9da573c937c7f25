"""Near-duplicates by an LSH forest of MinHash signatures, confirmed on full shingle sets.

1. Each text gives its set of shingle hashes, a digest of the set and a signature. Texts of equal sets make a class,
   and only the first of a class goes on.
2. The signature is read as several trees, each a sorted order of its own group of hashes. Neighbours in an order
   that share a prefix of the least depth make a region, and all pairs of a region are candidates. In a crowded one, rows
   that a search along similar sketches has reached are compared no more, as they belong together already.
3. A short sketch that travels with each row drops the candidates that are far from similar; the rest are joined to
   coarse clusters.
4. Within a cluster, all links are found on full sets: exactly, and without listing pairs. A cluster beyond a bound is first
   dealt in blocks that each meet its smallest document; only those that aren't linked with it meet all blocks.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.llm.common import bounded, cut, shingle_set, stored, text_slices
from packdex.llm.components import components

WORDS = 5
DEPTH = 8
LEAST_DEPTH = 4
#: The chance that no tree brings a pair just at the threshold together, at most.
MISS = 1e-5
#: Members of a region from which on a search replaces the comparison of all pairs at once.
REGION = 128
#: Documents of a block of a cluster.
BLOCK = 1_000


def tree_count(percent: int, depth: int = LEAST_DEPTH, miss: float = MISS) -> int:
    """Trees needed for a pair of similarity ``percent``/100 to share a prefix of ``depth`` hashes in one of them."""
    return math.ceil(math.log(miss) / math.log(1 - (percent / 100) ** depth)) if percent < 100 else 1


def signatures(sets: list[np.ndarray], size: int) -> np.ndarray:
    """(sets, size) MinHash values (uint32) of non-empty sets of 64-bit hashes."""
    draw = np.random.default_rng(1991)
    masks = draw.integers(0, 1 << 32, size, dtype=np.uint32)
    odd = draw.integers(0, 1 << 31, size, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
    out = np.empty((len(sets), size), np.uint32)
    flat = (np.concatenate(sets) >> np.uint64(32)).astype(np.uint32)
    starts = np.cumsum([0, *map(len, sets[:-1])])
    for k in range(size):
        out[:, k] = np.minimum.reduceat((flat ^ masks[k]) * odd[k], starts)
    return out


def sketches(signs: np.ndarray) -> np.ndarray:
    """Four bits of each value, two values to a byte."""
    nibbles = ((signs * np.uint32(0x9E3779B1)) >> np.uint32(28)).astype(np.uint8)
    return (nibbles[:, ::2] << 4) | nibbles[:, 1::2]


def profiles(docs: DataFrame, trees: int, depth: int = DEPTH, words: int = WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, digest, orders ARRAY<BINARY>, sketch): digest, orders and sketch are null for texts without words."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_slices(batches, "__text", 1 << 20):
            sets = [shingle_set((x or "").encode("utf-8", "surrogatepass"), words) for x in part.column("__text").to_pylist()]
            full = [k for k, s in enumerate(sets) if len(s)]
            digest, orders, sketch = ([None] * len(sets) for _ in range(3))
            if full:
                signs = signatures([sets[k] for k in full], trees * depth)
                short = sketches(signs)
                keys = signs.astype(">u4").reshape(len(full), trees, depth)
                for row, k in enumerate(full):
                    digest[k] = hashlib.blake2b(sets[k].tobytes(), digest_size=16).digest()
                    orders[k] = [x.tobytes() for x in keys[row]]
                    sketch[k] = short[row].tobytes()
            yield pa.RecordBatch.from_arrays([part.column("__id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(digest, pa.binary()), pa.array(orders, pa.list_(pa.binary())), pa.array(sketch, pa.binary())], ["id", "n_shingles", "digest", "orders", "sketch"])

    return docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).mapInArrow(run, f"id {id_type}, n_shingles bigint, digest binary, orders array<binary>, sketch binary")


def joined(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """A label for each of ``n`` rows: the first row that the links (i, j) join it to."""
    label = np.arange(n)
    while True:
        before = label.copy()
        np.minimum.at(label, i, label[j])
        np.minimum.at(label, j, label[i])
        label = label[label]
        if (label == before).all():
            return label


class _Regions:
    """Links of the regions of one sorted run of signatures."""

    def __init__(self, percent: int, values: int):
        self.percent = percent
        alike = percent / 100 + (1 - percent / 100) / 16
        # 4.7 standard deviations below what a pair at the threshold shows
        self.enough = values * (alike - 4.7 * math.sqrt(alike * (1 - alike) / values))

    def similar(self, x: tuple, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """The pairs (i, j) of similar sketches; one row i is compared with all of j."""
        _, sizes, _, sketch = x
        a, b = sizes[i], sizes[j]
        fit = 100 * np.minimum(a, b) >= self.percent * np.maximum(a, b)
        i, j = (i[fit] if len(i) == len(j) else i), j[fit]
        d = sketch[i] ^ sketch[j]
        same = np.count_nonzero(d < 16, axis=1) + np.count_nonzero(d & 15 == 0, axis=1)
        near = same >= self.enough
        return np.stack([np.broadcast_to(i, len(j))[near], j[near]], axis=1)

    def links(self, x: tuple, lo: int, hi: int) -> Iterator[np.ndarray]:
        """Candidate links among rows lo..hi of a region: all, or in a crowded one enough to join the same rows."""
        if hi - lo <= REGION:
            i, j = np.triu_indices(hi - lo, 1)
            yield self.similar(x, i + lo, j + lo)
            return
        left = np.arange(lo, hi)
        while len(left) > 1:
            queue, left = [int(left[0])], left[1:]
            while queue and len(left):
                near = self.similar(x, np.array([queue.pop()]), left)
                if len(near):
                    yield near
                    left = np.setdiff1d(left, near[:, 1], assume_unique=True)
                    queue.extend(near[:, 1].tolist())


def candidate_links(rows: DataFrame, percent: int, trees: int, depth: int = DEPTH, least: int = LEAST_DEPTH) -> DataFrame:
    """(a, b): links of likely similar ids, few for each row and tree, from (id, n_shingles, orders, sketch)."""
    id_type = rows.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        regions = _Regions(percent, trees * depth)
        held: list[pa.RecordBatch] = []

        def columns(part: pa.Table) -> tuple:
            n = part.num_rows
            raw = lambda c, t: np.frombuffer(b"".join(part.column(c).to_pylist()), t).reshape(n, -1)
            return part.column("id").to_numpy(), part.column("n_shingles").to_numpy(), raw("order", ">u4"), raw("sketch", np.uint8)

        def found(part: pa.Table, last: bool) -> tuple[pa.RecordBatch | None, pa.Table]:
            """Links of the regions that have ended, and the rows of the one that may go on."""
            x, tree = columns(part), part.column("tree").to_numpy()
            new = np.flatnonzero((np.diff(tree) != 0) | (np.diff(x[2][:, :least].astype(np.int64), axis=0) != 0).any(axis=1)) + 1
            cuts = [0, *new.tolist(), len(tree)]
            if not last:
                if len(cuts) == 2:  # a region is held as a whole
                    return None, part
                rest = part.slice(cuts.pop(-2))
                cuts[-1] = len(tree) - rest.num_rows
            else:
                rest = part.slice(0, 0)
            got = [y for a, b in zip(cuts, cuts[1:]) if b - a > 1 for y in regions.links(x, a, b)]
            got = np.concatenate([y for y in got if len(y)] or [np.empty((0, 2), int)])
            # Of the links of a region, only who belongs together goes on: one link for each row.
            at = np.unique(got)
            to = joined(len(x[0]), got[:, 0], got[:, 1])[at]
            first = np.array(x[0])
            np.minimum.at(first, to, x[0][at])
            a, b = x[0][at], first[to]
            return pa.RecordBatch.from_arrays([pa.array(a[a != b]), pa.array(b[a != b])], ["a", "b"]), rest

        rest: pa.Table | None = None
        for batch in batches:
            held.append(batch)
            part = pa.Table.from_batches(held) if rest is None else pa.concat_tables([rest, pa.Table.from_batches(held)])
            held = []
            out, rest = found(part, False)
            if out is not None and out.num_rows:
                yield out
        if rest is not None and rest.num_rows:
            out, _ = found(rest, True)
            if out.num_rows:
                yield out

    prefix = F.substring("order", 1, 4 * least)
    dealt = rows.select("id", "n_shingles", "sketch", F.posexplode("orders").alias("tree", "order")).repartition("tree", prefix).sortWithinPartitions("tree", "order", "id")
    return dealt.mapInArrow(run, f"a {id_type}, b {id_type}").distinct()


def exact_labels(sets: list[np.ndarray], percent: int) -> np.ndarray:
    """A label for each set, equal if a chain of links joins two: 100 * intersection >= percent * union.

    Sets that a search has reached are done with, so that a set is compared only with those not yet reached.
    """
    n = len(sets)
    label = np.arange(n)
    sizes = np.array([len(s) for s in sets])
    if n == 2:
        both = len(np.intersect1d(*sets, assume_unique=True))
        if 100 * both >= percent * (sizes.sum() - both):
            label[1] = 0
        return label
    values, flat = np.unique(np.concatenate(sets), return_inverse=True)
    ends = np.cumsum(sizes)
    starts = ends - sizes
    mark = np.zeros(len(values), bool)
    left = np.ones(n, bool)
    rest, rest_of = flat, np.repeat(np.arange(n), sizes)
    open_ = held = n
    for seed in range(n):
        if not left[seed]:
            continue
        left[seed] = False
        open_ -= 1
        queue = [seed]
        while queue and open_:
            u = queue.pop()
            if 2 * open_ < held:  # half of what is searched has been reached
                keep = left[rest_of]
                rest, rest_of, held = rest[keep], rest_of[keep], open_
            own = flat[starts[u] : ends[u]]
            mark[own] = True
            shared = np.bincount(rest_of[mark[rest]], minlength=n)
            mark[own] = False
            near = np.flatnonzero(left & (100 * shared >= percent * (sizes + sizes[u] - shared)))
            label[near] = seed
            left[near] = False
            open_ -= len(near)
            queue.extend(near.tolist())
    return label


def _dealt(docs: DataFrame, members: DataFrame, work, words: int, id_col: str, text_col: str) -> DataFrame:
    """(a, b): what ``work`` finds among the sets of each (component, i, j) of ``members`` (node, component, i, j, lead).

    ``work`` takes the ids and sets of a group, in order of (lead, node), and gives for each the id that it is linked to.
    """
    id_type = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("node"), F.col(text_col).alias("text")).join(members, "node")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, ids, sets = None, [], []

        def done() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(np.array(ids)), pa.array(np.array(work(ids, sets)))], ["a", "b"])

        for part in text_slices(batches, "text"):
            for node, text, *now in zip(*(part.column(c).to_pylist() for c in ("node", "text", "component", "i", "j"))):
                if now != key:
                    if ids:
                        yield done()
                    key, ids, sets = now, [], []
                ids.append(node)
                sets.append(shingle_set((text or "").encode("utf-8", "surrogatepass"), words))
        if ids:
            yield done()

    placed = rows.select("node", "text", "component", "i", "j", "lead").repartition("component", "i", "j").sortWithinPartitions("component", "i", "j", "lead", "node")
    return placed.mapInArrow(run, f"a {id_type}, b {id_type}")


def confirmed_links(docs: DataFrame, clusters: DataFrame, percent: int, words: int = WORDS, id_col: str = "doc_id", text_col: str = "text", block: int = BLOCK) -> DataFrame:
    """(a, b): links on full sets that join the same documents as all links within clusters (node, component) do.

    Clusters of ``block`` documents or fewer are searched whole, in one task each. Of a larger one, the documents that are
    linked with its smallest one belong together; each of the others, few in a group of near copies, meets all of the
    cluster, block by block.
    """

    def least(ids: list, sets: list[np.ndarray]) -> list:
        label = exact_labels(sets, percent).tolist() if len(sets) > 1 else [0] * len(sets)
        first: dict = {}
        for k, name in zip(label, ids):
            first[k] = min(name, first.get(k, name))
        return [first[k] for k in label]

    def to_lead(ids: list, sets: list[np.ndarray]) -> list:
        lead, out = sets[0], []
        for name, own in zip(ids, sets):
            both = len(np.intersect1d(lead, own, assume_unique=True))
            out.append(ids[0] if 100 * both >= percent * (len(lead) + len(own) - both) else name)
        return out

    sizes = clusters.groupBy("component").agg(F.count("*").alias("n"), F.min("node").alias("first"))
    sized = clusters.join(sizes, "component").withColumn("blocks", F.ceil(F.col("n") / block).cast("int"))
    none = F.lit(0)
    links = _dealt(docs, sized.filter("blocks = 1").select("node", "component", none.alias("i"), none.alias("j"), none.alias("lead")), least, words, id_col, text_col)
    large = sized.filter("blocks > 1").withColumn("i", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    if large.isEmpty():
        return links
    leads = large.filter("node = first").withColumn("i", F.explode(F.expr("sequence(0, blocks - 1)")))
    dealt = large.filter("node <> first").select("node", "component", "i", none.alias("j"), F.lit(1).alias("lead")).union(leads.select("node", "component", "i", none.alias("j"), none.alias("lead")))
    met = stored(_dealt(docs, dealt, to_lead, words, id_col, text_col), "leads")
    links = links.union(met)
    # Who isn't linked with the first, against all of the cluster.
    rest = large.filter("node <> first").join(met.filter("a <> b").select(F.col("a").alias("node")), "node", "left_anti").select("node", "component", "blocks")
    rest = stored(rest, "others")
    parts = rest.groupBy("component").agg(F.ceil(F.count("*") / block).cast("int").alias("parts"))
    others = rest.join(parts, "component").withColumn("i", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")).withColumn("j", F.explode(F.expr("sequence(0, blocks - 1)")))
    every = large.join(parts, "component").select("node", "component", F.explode(F.expr("sequence(0, parts - 1)")).alias("p"), F.col("i").alias("j"))
    both = others.select("node", "component", "i", "j").union(every.select("node", "component", F.col("p").alias("i"), "j")).distinct()
    return links.union(_dealt(docs, both.withColumn("lead", none), least, words, id_col, text_col))


def near_duplicates(docs: DataFrame, percent: int = 80, words: int = WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id, kept): components of documents whose shingle sets overlap by ``percent`` or more.

    A set holds the distinct runs of ``words`` words; of fewer words, the whole sequence; a null text or one without
    words has an empty set and is linked with nothing. ``component_id`` is the smallest id reachable and ``kept`` marks
    that document. A row that repeats an id and its text is linked with it, and all such rows are kept or none. A row
    with a null id is linked with nothing, has a null component and is kept. Other columns are left aside; an empty
    table gives no rows.
    """
    trees = tree_count(percent)
    held = stored(profiles(docs, trees, words=words, id_col=id_col, text_col=text_col), "profiles")
    known = held.filter("id is not null and digest is not null")
    # Copies: the first id of a set stands for all; repeated ids are linked through a row of their own.
    classes = known.groupBy("digest").agg(F.min("id").alias("rep"), F.count("*").alias("n"))
    reps = known.join(classes.select("digest", F.col("rep").alias("id")), ["digest", "id"], "left_semi").dropDuplicates(["digest", "id"])
    coarse = components(candidate_links(reps, percent, trees))
    links = confirmed_links(docs.filter(F.col(id_col).isNotNull()), cut(coarse), percent, words, id_col, text_col)
    fine = components(links)
    classes = classes.join(fine.withColumnRenamed("node", "rep"), "rep", "left").select("digest", F.coalesce("component", "rep").alias("component"), "n", "rep")
    classes = classes.filter("n > 1 or component <> rep").select("digest", "component")
    out = held.select("id", "n_shingles", "digest").join(classes, "digest", "left").select("id", "n_shingles", F.coalesce("component", "id").alias("component_id"))
    return out.select(F.col("id").alias(id_col), "n_shingles", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))


def one_of_each(docs: DataFrame, percent: int = 80, words: int = WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, unchanged, without those that ``near_duplicates`` doesn't keep."""
    found = near_duplicates(docs.select(id_col, text_col), percent, words, id_col, text_col)
    gone = stored(found.filter(~F.col("kept")).select(id_col).distinct(), "copies")
    return docs.join(bounded(gone), id_col, "left_anti").select(*docs.columns)
