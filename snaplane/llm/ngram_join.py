"""N-gram Jaccard join: a blocked sparse product of documents by word n-grams.

Documents with the same n-gram set become one. The n-grams of a set are put in one order for
all documents, rare ones first, and only as many as the threshold calls for enter the
product; an entry pairs two sets only if sizes and positions still allow the overlap that
their sizes demand. In every block (the sets that share an entry) sets are first paired with
the block's most central set; after the links found there are closed into components, the
rest of the block is paired only across components. Every pair that links is thus found or
already connected, while a group of near copies costs pairs in proportion to its size. The
overlap of each pair left is counted on the whole sets.

How common an n-gram is comes from counts over all documents: tasks send sorted, packed,
pre-aggregated hashes. At most 2**20 of the commonest are told apart and broadcast (8 MB);
the order of the others is by hash. The order decides cost only, never the result.

Rules for special input: null and empty texts and texts without words have the empty set and
link with nothing; fewer words than n make one shingle of the whole; repeated rows are equal
sets and share a component; n-grams are compared by 64-bit hashes; only doc_id and text are
looked at.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import MapType
from pyspark.sql.window import Window

from snaplane.llm import textvec as tv
from snaplane.llm.components import connected_components
from snaplane.session import Scratch

COUNT_BITS = 40
COMMON = 24
MAX_COMMON = 1 << 20
BLOOM_BITS, MAX_BLOOM_BITS = 16, 1 << 28
BLOCK_LOT = 4096
COUNT_FLUSH = 1_000_000


@dataclass(frozen=True)
class Threshold:
    """Link when den * intersection >= num * union."""

    num: int
    den: int

    def prefix(self, n: np.ndarray) -> np.ndarray:
        return n - (self.num * n + self.den - 1) // self.den + 1


def shingle_rows(raw: np.ndarray, offs: np.ndarray, i: int, j: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-gram hashes of documents i to j, sorted by document and hash, and their rows."""
    words = tv.split_words(raw, offs, i, j)
    h = tv.word_hashes(words)
    grams, row = tv.gram_hashes(h, words.row, k)
    n = words.counts
    short = np.flatnonzero((n > 0) & (n < k))
    if len(short):
        whole = [tv.mix(np.array([_fold(h[words.first[r] : words.first[r + 1]])], tv.U64))[0] for r in short]
        grams, row = np.concatenate([grams, np.array(whole, tv.U64)]), np.concatenate([row, short])
    order = np.lexsort((grams, row))
    grams, row = grams[order], row[order]
    fresh = np.ones(len(grams), bool)
    fresh[1:] = (grams[1:] != grams[:-1]) | (row[1:] != row[:-1])
    return grams[fresh], row[fresh]


def _fold(hashes: np.ndarray) -> int:
    value = len(hashes)
    for x in hashes.tolist():
        value = (value * 0x2545F4914F6CDD1D + x + 1) & 0xFFFFFFFFFFFFFFFF
    return value


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))


def _set_batches(k: int):
    """(doc_id, n, fp): size and 128-bit fingerprint of each document's set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offs = tv.text_buffers(batch.column("text"))
            sizes, prints = np.zeros(batch.num_rows, np.int64), []
            for i, j in tv.row_chunks(offs):
                grams, row = shingle_rows(raw, offs, i, j, k)
                cut = np.searchsorted(row, np.arange(j - i + 1))
                sizes[i:j] = np.diff(cut)
                prints += [hashlib.blake2b(grams[cut[r] : cut[r + 1]].tobytes(), digest_size=16).digest() for r in range(j - i)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes), pa.array(prints, pa.binary())], names=["doc_id", "n", "fp"])

    return run


def pack_ascending(values: np.ndarray) -> bytes:
    """Ascending integers as differences of as few bytes each as fit."""
    step = np.diff(values, prepend=values[:1] * 0)
    width = max(1, (int(step.max()).bit_length() + 7) // 8)
    return bytes([width]) + np.ascontiguousarray(step.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes()


def unpack_ascending(data: bytes) -> np.ndarray:
    width = data[0]
    body = np.frombuffer(data, np.uint8, offset=1).reshape(-1, width)
    wide = np.zeros((len(body), 8), np.uint8)
    wide[:, :width] = body
    return np.cumsum(wide.view("<u8").ravel().astype(np.uint64))


def _count_batches(k: int, parts_log2: int):
    """(part, keys, counts): sorted hash prefixes of a batch with how many documents have them."""
    shift, low = np.uint64(64 - COUNT_BITS), np.uint64(COUNT_BITS - parts_log2)

    def flush(held: list[np.ndarray]) -> pa.RecordBatch:
        keys, counts = np.unique(np.concatenate(held), return_counts=True)
        cut = np.searchsorted(keys, np.arange((1 << parts_log2) + 1, dtype=np.uint64) << low)
        spans = [(p, int(cut[p]), int(cut[p + 1])) for p in range(1 << parts_log2) if cut[p] < cut[p + 1]]
        return pa.RecordBatch.from_arrays(
            [pa.array([p for p, _, _ in spans], pa.int32()), pa.array([pack_ascending(keys[a:b] - (np.uint64(p) << low)) for p, a, b in spans], pa.binary()), pa.array([counts[a:b].astype("<u4").tobytes() for _, a, b in spans], pa.binary())],
            names=["part", "keys", "counts"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            raw, offs = tv.text_buffers(batch.column("text"))
            for i, j in tv.row_chunks(offs):
                grams, _ = shingle_rows(raw, offs, i, j, k)
                held.append(grams >> shift)
                size += len(grams)
                if size > COUNT_FLUSH:
                    yield flush(held)
                    held, size = [], 0
        if size:
            yield flush(held)

    return run


def _common_of_part(parts_log2: int):
    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        held_k, held_c = [], []

        def merge() -> tuple[np.ndarray, np.ndarray]:
            k, inverse = np.unique(np.concatenate([keys, *held_k]), return_inverse=True)
            return k, np.bincount(inverse, np.concatenate([counts, *held_c]), len(k)).astype(np.int64)

        for batch in batches:
            for packed, n in zip(batch.column("keys"), batch.column("counts"), strict=True):
                held_k.append(unpack_ascending(packed.as_py()))
                held_c.append(np.frombuffer(n.as_py(), "<u4").astype(np.int64))
                if sum(map(len, held_k)) > COUNT_FLUSH:
                    (keys, counts), held_k, held_c = merge(), [], []
        keys, counts = merge()
        live = counts > COMMON
        token = keys[live] + (np.uint64(key[0].as_py()) << np.uint64(COUNT_BITS - parts_log2))
        yield pa.RecordBatch.from_arrays([pa.array(token.astype(np.int64)), pa.array(counts[live])], names=["token", "df"])

    return run


def common_grams(docs: DataFrame, k: int, work: Scratch, parts_log2: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash prefixes of the commonest n-grams and their document counts, at most 2**20 of them."""
    packed = docs.mapInArrow(_count_batches(k, parts_log2), "part int, keys binary, counts binary")
    counted = work.save(packed.groupBy("part").applyInArrow(_common_of_part(parts_log2), "token long, df long"), "common")
    by_size = {r["b"]: r["n"] for r in counted.groupBy(F.floor(F.log2("df")).cast("int").alias("b")).agg(F.count(F.lit(1)).alias("n")).collect()}
    least, total = 0, 0
    for b in sorted(by_size, reverse=True):
        total += by_size[b]
        if total > MAX_COMMON:
            least = 1 << (b + 1)
            break
    rows = counted.where(F.col("df") >= least).toArrow()
    work.free("common")
    token, df = rows.column("token").to_numpy().astype(np.uint64), rows.column("df").to_numpy()
    order = np.argsort(token)
    return token[order], df[order]


def _prefix_batches(k: int, threshold: Threshold, token: np.ndarray, df: np.ndarray, bloom: np.ndarray | None):
    """Entries of the product: for each document the first n-grams in the common order."""
    shift = np.uint64(64 - COUNT_BITS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = _in_bloom(batch, bloom)
            raw, offs = tv.text_buffers(batch.column("text"))
            ids = batch.column("doc_id")
            for i, j in tv.row_chunks(offs):
                grams, row = shingle_rows(raw, offs, i, j, k)
                rank = np.zeros(len(grams), np.int64)
                if len(token) and len(grams):
                    at = np.minimum(np.searchsorted(token, grams >> shift), len(token) - 1)
                    rank = np.where(token[at] == grams >> shift, df[at], 0)
                order = np.lexsort((grams, rank, row))
                grams, row, rank = grams[order], row[order], rank[order]
                n = np.bincount(row, minlength=j - i)
                first = np.concatenate([[0], np.cumsum(n)])[:-1]
                place = np.arange(len(row)) - first[row]
                keep = place < threshold.prefix(n)[row]
                row = row[keep]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(grams[keep].view(np.int64)), ids.take(pa.array(row + i)), pa.array(n[row].astype(np.int32)), pa.array(place[keep].astype(np.int32)), pa.array(rank[keep] > 0)],
                    names=["token", "doc_id", "n", "pos", "common"],
                )

    return run


def _bloom_slots(ids: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    h = tv.mix(ids.astype(np.int64).view(np.uint64))
    return (h >> np.uint64(32)) % np.uint64(bits), (h & np.uint64(0xFFFFFFFF)) % np.uint64(bits)


def _bloom_rows(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            slots = np.concatenate(_bloom_slots(batch.column(0).to_numpy(), bits))
            yield pa.RecordBatch.from_arrays([pa.array((slots >> np.uint64(6)).astype(np.int32)), pa.array(np.left_shift(np.uint64(1), slots & np.uint64(63)).view(np.int64))], names=["word", "bits"])

    return run


def only_of(texts: DataFrame, ids: DataFrame, most_bits: int = MAX_BLOOM_BITS) -> tuple[DataFrame, np.ndarray | None]:
    """Texts whose doc_id is among ``ids`` (one column).

    Up to 16 million ids become a bitmap of 16 bits each, 32 MB at most, for the tasks that
    read the texts to look into: it keeps nearly all others out. More ids are joined.
    """
    bits = 1 << max(10, (ids.count() * BLOOM_BITS - 1).bit_length())
    if bits > most_bits:
        wanted = ids.select(F.col(ids.columns[0]).alias("__wanted")).distinct()
        return texts.join(wanted, texts["doc_id"] == F.col("__wanted"), "left_semi"), None
    words = np.zeros(bits // 64, np.uint64)
    rows = ids.mapInArrow(_bloom_rows(bits), "word int, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
    words[rows.column("word").to_numpy()] = rows.column("bits").to_numpy().view(np.uint64)
    return texts, words


def _in_bloom(batch: pa.RecordBatch, bloom: np.ndarray | None) -> pa.RecordBatch:
    if bloom is None or not batch.num_rows:
        return batch
    a, b = _bloom_slots(batch.column("doc_id").to_numpy(), len(bloom) * 64)
    one, low = np.uint64(1), np.uint64(63)
    hit = (bloom[a >> np.uint64(6)] >> (a & low)) & (bloom[b >> np.uint64(6)] >> (b & low)) & one
    return batch.filter(pa.array(hit.astype(bool)))


def _needed_sets(k: int, bloom: np.ndarray | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = _in_bloom(batch, bloom)
            raw, offs = tv.text_buffers(batch.column("text"))
            ids = batch.column("doc_id")
            for i, j in tv.row_chunks(offs):
                grams, row = shingle_rows(raw, offs, i, j, k)
                cut = np.searchsorted(row, np.arange(j - i + 1))
                yield pa.RecordBatch.from_arrays([ids.slice(i, j - i), pa.array([grams[cut[r] : cut[r + 1]].tobytes() for r in range(j - i)], pa.binary())], names=["id", "grams"])

    return run


def _link_batches(threshold: Threshold):
    def overlaps(left: pa.Array, right: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Sizes of both sets together and of their intersection, by one sort of all pairs' n-grams."""
        sizes = (np.diff(np.asarray(left.offsets)) + np.diff(np.asarray(right.offsets))) // 8
        pair = np.concatenate([np.repeat(np.arange(len(c)), np.diff(np.asarray(c.offsets)) // 8) for c in (left, right)])
        grams = np.concatenate([np.frombuffer(c.data, np.uint64) for c in (left, right)])
        order = np.lexsort((grams, pair))
        grams, pair = grams[order], pair[order]
        both = (grams[1:] == grams[:-1]) & (pair[1:] == pair[:-1])
        return sizes, np.bincount(pair[1:][both], minlength=len(sizes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, part in _pair_blocks(batch):
                total, both = overlaps(*part)
                mask = pa.array(threshold.den * both >= threshold.num * (total - both), pa.bool_())
                yield pa.RecordBatch.from_arrays([batch.column(c).slice(at, len(total)).filter(mask) for c in ("a", "b")], names=["a", "b"])

    return run


@dataclass
class _Sets:
    """Sets of one side of some pairs: their bytes, one after another, and bounds."""

    data: np.ndarray
    offsets: np.ndarray

    def __len__(self) -> int:
        return len(self.offsets) - 1


def _pair_blocks(batch: pa.RecordBatch, most: int = 1 << 23) -> Iterator[tuple[int, tuple[_Sets, _Sets]]]:
    """Runs of pairs whose sets together have about ``most`` bytes; a larger pair stands alone."""
    sides = []
    for name in ("grams_a", "grams_b"):
        column = batch.column(name).cast(pa.large_binary())
        offsets = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
        data = column.buffers()[2]
        sides.append((np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8), offsets))
    ends = sides[0][1] + sides[1][1]
    i, n = 0, batch.num_rows
    while i < n:
        j = min(n, max(i + 1, int(np.searchsorted(ends, ends[i] + most, "right")) - 1))
        yield i, tuple(_Sets(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]) for data, offs in sides)
        i = j


def _allowed(threshold: Threshold, n: str, pos: str, m: str, qos: str):
    """Whether two entries can still reach the overlap their sizes demand, this being their first common one."""
    small, large = F.least(n, m), F.greatest(n, m)
    most = F.least(F.col(n) - F.col(pos), F.col(m) - F.col(qos))
    return (small * threshold.den >= large * threshold.num) & (most * (threshold.den + threshold.num) >= (F.col(n) + F.col(m)) * threshold.num)


def _pairs_of(rows: DataFrame, threshold: Threshold, work: Scratch) -> DataFrame:
    """(a, b): pairs of sets of different components that share a block and may link.

    A block of more than BLOCK_LOT sets is cut into lots by hash, and every pair of lots is
    met in a task of its own, so no task holds such a block.
    """
    lots = rows.groupBy("token").agg(F.ceil(F.count(F.lit(1)) / BLOCK_LOT).cast("int").alias("lots"))
    dealt = work.save(rows.join(lots, "token").withColumn("lot", F.pmod(F.xxhash64("doc_id"), "lots").cast("int")), "dealt")
    every = F.explode(F.sequence(F.lit(0), F.col("lots") - 1))
    left = dealt.select("token", F.col("lot").alias("x"), every.alias("y"), "doc_id", "n", "pos", "root")
    right = dealt.select("token", every.alias("x"), F.col("lot").alias("y"), F.col("doc_id").alias("b"), F.col("n").alias("m"), F.col("pos").alias("qos"), F.col("root").alias("other"))
    met = left.join(right, ["token", "x", "y"]).where((F.col("doc_id") > F.col("b")) & (F.col("root") != F.col("other")) & _allowed(threshold, "n", "pos", "m", "qos"))
    return met.select(F.col("doc_id").alias("a"), "b").distinct()


def _set_sizes(texts: DataFrame, k: int, work: Scratch, name: str) -> DataFrame:
    return work.save(texts.mapInArrow(_set_batches(k), "doc_id long, n long, fp binary"), name)


def _roots(spark: SparkSession, texts: DataFrame, sets: DataFrame, k: int, threshold: Threshold, work: Scratch) -> DataFrame:
    """(fp, component_id) of all sets that are not empty; every doc_id has one set."""
    classes = work.save(sets.where("n > 0 and doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("rep")), "classes")
    parts = max(4, min(12, (int(spark.conf.get("spark.sql.shuffle.partitions")) * 2 - 1).bit_length()))
    token, df = common_grams(texts, k, work, parts)

    named = texts.where(F.col("doc_id").isNotNull())
    # A copy of a set that the bitmap lets in only links with its own set again.
    some, chosen = only_of(named, classes.select("rep"))
    entries = some.mapInArrow(_prefix_batches(k, threshold, token, df, chosen), "token long, doc_id long, n int, pos int, common boolean")
    entries = work.save(entries, "entries")
    rare = entries.where("not common")
    every = Window.partitionBy("token")
    central = F.struct("pos", F.col("doc_id").alias("id"), F.col("n").alias("size"))
    rare = rare.withColumn("mates", F.count(F.lit(1)).over(every)).withColumn("pivot", F.min(central).over(every)).where("mates > 1")
    common = entries.where("common")
    pivots = common.groupBy("token").agg(F.min(central).alias("pivot"), F.count(F.lit(1)).alias("mates")).where("mates > 1")
    fields = ("token", "doc_id", "n", "pos", F.col("pivot.id").alias("p"), F.col("pivot.size").alias("p_n"), F.col("pivot.pos").alias("p_pos"))
    blocks = work.save(rare.select(*fields).unionByName(common.join(pivots, "token").select(*fields)), "blocks")
    work.free("entries")

    first = blocks.where((F.col("doc_id") != F.col("p")) & _allowed(threshold, "n", "pos", "p_n", "p_pos")).select(F.col("doc_id").alias("a"), F.col("p").alias("b")).distinct()
    first = work.save(first, "pairs-1")
    links = work.save(_verify(named, first, k, threshold), "links-1")
    roots = work.save(connected_components(links, work, "cc1"), "roots-1")

    known = blocks.join(roots.withColumnRenamed("id", "doc_id"), "doc_id", "left").withColumn("root", F.coalesce("root", "doc_id")).drop("p", "p_n", "p_pos")
    mixed = known.groupBy("token").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("token")
    open_rows = work.save(known.join(mixed, "token"), "open")
    tested = first.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    second = work.save(_pairs_of(open_rows, threshold, work).join(tested, ["a", "b"], "left_anti"), "pairs-2")
    work.free("blocks", "open", "dealt")
    if second.take(1):
        more = work.save(_verify(named, second, k, threshold), "links-2")
        if more.take(1):
            roots = work.save(connected_components(links.unionByName(more), work, "cc2"), "roots-2")
    named = work.save(classes.join(roots, classes["rep"] == roots["id"], "left").select("fp", F.coalesce("root", "rep").alias("component_id")), "named")
    work.keep_only("sets", "own", "numbered", "named")
    return named


def _grouped(spark: SparkSession, texts: DataFrame, sets: DataFrame, k: int, threshold: Threshold, work: Scratch) -> DataFrame:
    """(doc_id, n, component_id) of every row, where each doc_id has one set."""
    named = _roots(spark, texts, sets, k, threshold, work)
    return sets.join(named, "fp", "left").select("doc_id", "n", F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def _ids_with_two_sets(sets: DataFrame) -> bool:
    return bool(sets.where("doc_id is not null").groupBy("doc_id").agg((F.min("fp") != F.max("fp")).alias("two")).where("two").take(1))


def _numbered(rows: DataFrame, work: Scratch) -> DataFrame:
    """Rows with a number of their own in ``__row``, written so that it stays."""
    return work.save(rows.withColumn("__row", F.monotonically_increasing_id()), "numbered")


def ngram_components(spark: SparkSession, docs: DataFrame, k: int = 3, num: int = 90, den: int = 100) -> DataFrame:
    """(doc_id, n_shingles, component_id), a row for each row of ``docs``.

    Rows that share an id and differ in their sets are documents of their own.
    """
    threshold, work = Threshold(num, den), Scratch(spark, "ngram-join")
    texts = _texts(docs)
    sets = _set_sizes(texts, k, work, "sets")
    if not _ids_with_two_sets(sets):
        return _grouped(spark, texts, sets, k, threshold, work).withColumnRenamed("n", "n_shingles")
    rows = _numbered(texts.where("doc_id is not null"), work)
    own = rows.select(F.col("__row").alias("doc_id"), "text")
    groups = work.save(_grouped(spark, own, _set_sizes(own, k, work, "own"), k, threshold, work).withColumnRenamed("component_id", "root"), "grouped")
    found = groups.withColumnRenamed("doc_id", "__row").join(rows.select("__row", "doc_id"), "__row")
    least = found.groupBy("root").agg(F.min("doc_id").alias("least"))
    component = F.when(F.col("n") > 0, F.col("least")).otherwise(F.col("doc_id"))
    unnamed = sets.where("doc_id is null").select("doc_id", F.col("n").alias("n_shingles"), F.lit(None).cast("long").alias("component_id"))
    return found.join(least, "root").select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id")).unionByName(unnamed)


def _verify(texts: DataFrame, pairs: DataFrame, k: int, threshold: Threshold) -> DataFrame:
    """The pairs whose whole sets meet the threshold."""
    some, bloom = only_of(texts, pairs.select(F.explode(F.array("a", "b")).alias("id")))
    sets = some.mapInArrow(_needed_sets(k, bloom), "id long, grams binary")
    left = pairs.join(sets.select(F.col("id").alias("a"), F.col("grams").alias("grams_a")), "a")
    both = left.join(sets.select(F.col("id").alias("b"), F.col("grams").alias("grams_b")), "b")
    return both.select("a", "b", "grams_a", "grams_b").mapInArrow(_link_batches(threshold), "a long, b long")


def one_of_each_group(spark: SparkSession, docs: DataFrame, k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """One row of ``docs``, all columns, of each group of near copies: one with the smallest doc_id.

    A group's rows of that id with equal sets leave the one that is first by a hash of all
    columns. Rows that share an id but differ in their sets are documents of their own. Rows
    without an id are in no group and stay.
    """
    threshold, work = Threshold(num, den), Scratch(spark, "near-copies")
    texts = _texts(docs)
    sets = _set_sizes(texts, k, work, "sets")
    whole = docs.where(docs["doc_id"].isNull())
    if _ids_with_two_sets(sets):
        rows = _numbered(docs.where(docs["doc_id"].isNotNull()), work)
        own = rows.select(F.col("__row").alias("doc_id"), F.col("text").cast("string").alias("text"))
        groups = _grouped(spark, own, _set_sizes(own, k, work, "own"), k, threshold, work).withColumnRenamed("doc_id", "__row")
        first = F.min(F.struct(F.col("doc_id").cast("long").alias("id"), F.col("__row").alias("row")))
        kept = groups.join(rows.select("__row", "doc_id"), "__row").groupBy("component_id").agg(first.alias("first")).select(F.col("first.row").alias("__kept"))
        return rows.join(kept, rows["__row"] == kept["__kept"], "left_semi").drop("__row").unionByName(whole)
    groups = _grouped(spark, texts, sets, k, threshold, work)
    kept = groups.where(F.col("doc_id") == F.col("component_id")).groupBy(F.col("doc_id").alias("__kept")).agg(F.count(F.lit(1)).alias("times"))
    kept = work.save(kept, "kept")
    named = docs.where(docs["doc_id"].isNotNull())
    stay = named.join(kept, named["doc_id"] == kept["__kept"], "left_semi")
    if kept.where("times > 1").take(1):
        order = F.xxhash64(*[f.name for f in docs.schema.fields if not isinstance(f.dataType, MapType)])
        stay = stay.withColumn("__nth", F.row_number().over(Window.partitionBy("doc_id").orderBy(order))).where("__nth = 1").drop("__nth")
    return stay.unionByName(whole)
