"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Only DataFrame expressions are used. Every source is cut into blocks by a seeded hash of
the row, so a source's block count, not its row count, bounds all small tables. Whole passes
over a source and one partial pass give its target number of words; the drawn (block, pass)
units of all sources are dealt to output shards by a tree whose nodes split exact per-source
counts with sequential hypergeometric draws; each shard then owns disjoint runs of every
source's permuted unit list.

Rules for special input: null texts have size 0; a null source is a source of its own and
stands last; an empty table gives an empty result; repeated rows are rows like any other;
zero-size rows are carried with nothing taken; columns of the input other than doc_id, text
and source are not looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.session import Scratch

WEIGHTS = (5, 2, 1)
MAX_REPEAT = 3
MAX_BLOCKS = 4096
ROWS_PER_BLOCK = 32
EDGE_ROUNDS = 4
TASK_WORDS = 1 << 23
WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def capped_targets(per_source: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = MAX_REPEAT) -> DataFrame:
    """(source, source_size, n_rows) plus idx, weight, target; one row per source.

    With every source below ``cap`` times its size, target = level * weight. Sorted by
    cap/weight, the sources that hit their cap are a prefix, so running sums find the level.
    """
    ranked = per_source.withColumn("idx", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    pick = F.array(*[F.lit(float(w)) for w in weights])
    ranked = ranked.withColumn("weight", F.element_at(pick, (F.col("idx") % len(weights) + 1).cast("int"))).withColumn("most", F.col("source_size") * float(cap))
    order = Window.orderBy(F.col("most") / F.col("weight"), "idx")
    every = Window.partitionBy()
    ranked = (
        ranked.withColumn("total", F.sum(F.col("source_size").cast("double")).over(every))
        .withColumn("capped_before", F.coalesce(F.sum("most").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("weight_from", F.sum("weight").over(order.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("level", (F.col("total") - F.col("capped_before")) / F.col("weight_from"))
        .withColumn("is_capped", F.col("most") <= F.col("level") * F.col("weight"))
        .withColumn("final_level", F.min(F.when(~F.col("is_capped"), F.struct(F.col("most") / F.col("weight"), F.col("idx"), F.col("level")))).over(every)["level"])
    )
    target = F.when(F.col("is_capped"), F.col("most")).otherwise(F.col("final_level") * F.col("weight"))
    return ranked.withColumn("target", F.coalesce(target, F.lit(0.0))).select("source", "source_size", "n_rows", "idx", "weight", "target")


def _let(value: Column, body) -> Column:
    """Evaluate ``value`` once and use it several times."""
    return F.transform(F.array(value), body)[0]


def hypergeometric(total: Column, marked: Column, draws: Column, u: Column) -> Column:
    """Number of marked items among ``draws`` out of ``total``, at quantile ``u``, by summing weights."""
    low, high = F.greatest(F.lit(0).cast("long"), draws + marked - total), F.least(draws, marked)

    def log_step(k: Column) -> Column:
        return F.log(((marked - k + 1) * (draws - k + 1)).cast("double") / (k * (total - marked - draws + k)).cast("double"))

    def weigh(acc: Column, k: Column) -> Column:
        now = F.when(k == low, F.lit(0.0)).otherwise(acc["w"] + log_step(k))
        return _let(F.struct(now.alias("w"), F.greatest(acc["top"], now).alias("top"), acc["top"].alias("was"), acc["s"].alias("s")), lambda v: F.struct(v["w"].alias("w"), v["top"].alias("top"), (v["s"] * F.exp(v["was"] - v["top"]) + F.exp(v["w"] - v["top"])).alias("s")))

    start = F.struct(F.lit(0.0).alias("w"), F.lit(-1e300).alias("top"), F.lit(0.0).alias("s"))
    walked = F.aggregate(F.sequence(low, high), start, weigh)

    def find(top: Column, goal: Column) -> Column:
        def step(acc: Column, k: Column) -> Column:
            now = F.when(k == low, F.lit(0.0)).otherwise(acc["w"] + log_step(k))
            return _let(now, lambda w: F.struct(w.alias("w"), (acc["c"] + F.exp(w - top)).alias("c"), F.when(acc["c"] < goal, k).otherwise(acc["k"]).alias("k")))

        return F.aggregate(F.sequence(low, high), F.struct(F.lit(0.0).alias("w"), F.lit(0.0).alias("c"), low.alias("k")), step)["k"]

    return _let(walked, lambda v: find(v["top"], u * v["s"]))


def _uniform(*parts: Column) -> Column:
    return F.pmod(F.xxhash64(*parts), F.lit(1 << 40)).cast("double") / float(1 << 40)


def _split(counts: Column, draws: Column, node: Column, seed: int) -> Column:
    """Left child's counts: a multivariate-hypergeometric draw, source after source."""

    def step(acc: Column, item: Column) -> Column:
        drawn = hypergeometric(acc["total"], item["n"], acc["draws"], _uniform(F.lit(seed), node, item["idx"]))
        return _let(drawn, lambda x: F.struct((acc["total"] - item["n"]).alias("total"), (acc["draws"] - x).alias("draws"), F.concat(acc["out"], F.array(x)).alias("out")))

    total = F.aggregate(counts, F.lit(0).cast("long"), lambda a, c: a + c["n"])
    start = F.struct(total.alias("total"), draws.alias("draws"), F.array().cast("array<long>").alias("out"))
    return F.aggregate(counts, start, step)["out"]


def splitting_tree(quotas: DataFrame, shards: int, seed: int) -> DataFrame:
    """(idx, quota) to (idx, shard, n): exact counts whose sums over shards are the quotas."""
    state = quotas.groupBy().agg(F.sort_array(F.collect_list(F.struct(F.col("idx"), F.col("quota").alias("n")))).alias("counts"))
    state = state.select(F.lit(0).alias("lo"), F.lit(shards).alias("hi"), "counts")
    depth = max(0, (shards - 1).bit_length())
    for _ in range(depth):
        middle = ((F.col("lo") + F.col("hi")) / 2).cast("int")
        total = F.aggregate("counts", F.lit(0).cast("long"), lambda a, c: a + c["n"])
        draws = (total * (middle - F.col("lo")) / (F.col("hi") - F.col("lo"))).cast("long")
        left = _split(F.col("counts"), draws, F.concat_ws("-", F.col("lo"), F.col("hi")), seed)
        state = state.select("lo", "hi", middle.alias("mid"), "counts", left.alias("left"))
        part_left = F.zip_with("counts", "left", lambda c, x: F.struct(c["idx"].alias("idx"), x.alias("n")))
        part_right = F.zip_with("counts", "left", lambda c, x: F.struct(c["idx"].alias("idx"), (c["n"] - x).alias("n")))
        both = F.array(F.struct(F.col("lo"), F.col("mid").alias("hi"), part_left.alias("counts")), F.struct(F.col("mid").alias("lo"), F.col("hi"), part_right.alias("counts")))
        split = state.select(F.when(F.col("hi") - F.col("lo") > 1, both).otherwise(F.array(F.struct("lo", "hi", "counts"))).alias("parts"))
        state = split.select(F.explode("parts").alias("p")).select("p.lo", "p.hi", "p.counts")
    return state.select(F.col("lo").alias("shard"), F.explode("counts").alias("c")).select("c.idx", "shard", "c.n")


def _fill(rows: DataFrame, seed: int) -> DataFrame:
    """Take rows of one block in seeded order while they fit into ``left``; later rounds fill what long rows left."""
    block = Window.partitionBy("idx", "block")
    order = block.orderBy(F.xxhash64("h", F.lit(seed)), "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    for _ in range(EDGE_ROUNDS):
        rows = rows.withColumn("fits", _fits()).withColumn("upto", F.sum(F.when(F.col("fits"), F.col("size")).otherwise(0)).over(order))
        rows = rows.withColumn("now", F.col("fits") & (F.col("upto") <= F.col("left")))
        rows = rows.withColumn("left", F.col("left") - F.sum(F.when(F.col("now"), F.col("size")).otherwise(0)).over(block)).withColumn("in_edge", F.col("in_edge") | F.col("now"))
    return rows.drop("fits", "upto", "now")


def _fits() -> Column:
    return ~F.col("in_edge") & (F.col("size") > 0) & (F.col("size") <= F.col("left"))


def _fill_all(rows: DataFrame, seed: int, work: Scratch) -> DataFrame:
    """Fill the edge blocks, at most one a source, until no row fits; every round takes at least one that does."""
    rows = work.save(_fill(rows.withColumn("in_edge", F.lit(False)), seed), "edge-0")
    turn = 0
    while rows.where(_fits()).take(1):
        turn += 1
        rows = work.save(_fill(rows, seed), f"edge-{turn}")
        work.free(f"edge-{turn - 1}")
    return rows


def mix_sources(spark: SparkSession, docs: DataFrame, shards: int = 8, seed: int = 17, weights: tuple[int, ...] = WEIGHTS, cap: int = MAX_REPEAT) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, copies, taken, placements.

    ``placements`` lists (shard, pass) of each copy. The number of blocks of a source follows
    its rows up to 4096; the last block of a partial pass is taken row by row, in seeded
    order, until the target is met or no row fits.

    The small tables have one row per block, at most 4096 a source. The targets and the tree
    hold one entry per source in one task, which suits up to some thousands of sources.
    """
    work = Scratch(spark, "mixing")
    rows = docs.select(
        docs["doc_id"].cast("long").alias("doc_id"),
        docs["source"].cast("string").alias("source"),
        word_count(docs["text"].cast("string")).alias("size"),
        F.xxhash64(F.lit(seed), docs["doc_id"]).alias("h"),
    )
    rows = work.save(rows, "rows")
    per_source = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_rows"))
    targets = capped_targets(per_source, weights, cap)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    targets = targets.withColumn("passes", F.least(F.floor(ratio + 1e-12), F.lit(cap)).cast("int")).withColumn("rest", F.greatest(F.col("target") - F.col("passes") * F.col("source_size"), F.lit(0.0)))
    targets = work.save(targets.withColumn("n_blocks", F.greatest(F.lit(1), F.least(F.lit(MAX_BLOCKS), F.ceil(F.col("n_rows") / ROWS_PER_BLOCK))).cast("int")), "targets")
    keyed = rows.join(targets.select(F.col("source").alias("s"), "idx", "n_blocks"), rows["source"].eqNullSafe(F.col("s"))).select("doc_id", "size", "h", "idx", F.pmod("h", "n_blocks").cast("int").alias("block"))
    keyed = work.save(keyed, "keyed")

    blocks = keyed.groupBy("idx", "block").agg(F.sum("size").alias("words")).join(targets.select("idx", "passes", "rest"), "idx")
    order = Window.partitionBy("idx").orderBy(F.xxhash64(F.lit(seed), F.lit("pass"), "idx", "block"), "block")
    upto = F.sum("words").over(order.rowsBetween(Window.unboundedPreceding, 0))
    blocks = blocks.withColumn("upto", upto).withColumn("left", F.col("rest") - (F.col("upto") - F.col("words")))
    blocks = blocks.withColumn("part", F.when(F.col("left") <= 0, "none").when(F.col("words") <= F.col("left"), "whole").otherwise("edge"))
    blocks = work.save(blocks, "blocks")

    full = blocks.where("passes > 0").select("idx", "block", F.explode(F.sequence(F.lit(0), F.col("passes") - 1)).alias("pass"), F.lit(False).alias("edge"), F.lit(0.0).alias("left"))
    partial = blocks.where("part <> 'none'").select("idx", "block", F.col("passes").alias("pass"), (F.col("part") == "edge").alias("edge"), "left")
    units = full.unionByName(partial)
    deal = Window.partitionBy("idx").orderBy(F.xxhash64(F.lit(seed), F.lit("deal"), "idx", "block", "pass"), "block", "pass")
    units = work.save(units.withColumn("nth", F.row_number().over(deal) - 1), "units")
    tree = splitting_tree(units.groupBy("idx").agg(F.count(F.lit(1)).alias("quota")), shards, seed)
    run = Window.partitionBy("idx").orderBy("shard").rowsBetween(Window.unboundedPreceding, 0)
    runs = work.save(tree.withColumn("stop", F.sum("n").over(run)).where("n > 0").select(F.col("idx").alias("i"), "shard", (F.col("stop") - F.col("n")).alias("start"), "stop"), "runs")
    dealt = units.join(runs, (F.col("idx") == F.col("i")) & (F.col("nth") >= F.col("start")) & (F.col("nth") < F.col("stop"))).drop("i", "start", "stop")
    per_block = dealt.groupBy("idx", "block").agg(
        F.sort_array(F.collect_list(F.when(~F.col("edge"), F.struct("pass", "shard")))).alias("whole"),
        F.max(F.when(F.col("edge"), F.struct(F.col("pass"), F.col("shard"), F.col("left")))).alias("edge"),
    )
    per_block = work.save(per_block, "per_block")

    edges = per_block.where("edge is not null").select("idx", "block", F.col("edge.left").alias("left"))
    in_edge = _fill_all(keyed.join(edges, ["idx", "block"]), seed, work)
    plain = keyed.join(edges.select("idx", "block"), ["idx", "block"], "left_anti").withColumn("in_edge", F.lit(False))
    both = plain.select("doc_id", "size", "idx", "block", "in_edge").unionByName(in_edge.select("doc_id", "size", "idx", "block", "in_edge"))
    none = F.array().cast("array<struct<pass:int,shard:int>>")
    placed = F.concat(F.coalesce("whole", none), F.when(F.col("in_edge") & F.col("edge").isNotNull(), F.array(F.struct(F.col("edge.pass").alias("pass"), F.col("edge.shard").alias("shard")))).otherwise(none))
    joined = both.join(per_block, ["idx", "block"], "left").join(targets.select("idx", "source", "source_size", "target"), "idx")
    result = joined.select("doc_id", "source", "size", "source_size", "target", placed.alias("placements"))
    result = result.withColumn("copies", F.size("placements")).withColumn("taken", (F.col("size") * F.col("copies")).cast("long"))
    work.free("rows", "blocks", "units", "runs")
    return result


def expand_mix(docs: DataFrame, mixed: DataFrame, shards: int = 8, seed: int = 17, with_shard: bool = False, task_words: int = TASK_WORDS) -> DataFrame:
    """The mixed rows themselves: each document once per placement, in columns of ``docs``.

    Every shard's rows go to tasks of their own, as many as its words call for, and are
    shuffled within them; no task, so no file written from here, holds rows of two shards.
    Rows with one id share its placements; rows without an id appear once each, in a shard
    drawn by their text. ``with_shard`` adds a column ``mix_shard``.
    """
    work = Scratch(docs.sparkSession, "mixed")
    placed = mixed.where("doc_id is not null").groupBy("doc_id").agg(F.max("placements").alias("placements"), F.sum("taken").alias("taken"))
    placed = work.save(placed, "placed")
    words = placed.agg(F.sum("taken")).first()[0] or 0
    tasks = max(1, -(-words // (shards * task_words)))
    spread = placed.select(F.col("doc_id").alias("__id"), F.explode("placements").alias("__p"))
    joined = docs.join(spread, docs["doc_id"] == F.col("__id")).select(*[docs[c] for c in docs.columns], F.col("__p.shard").alias("__shard"), F.xxhash64(F.lit(seed), F.col("__p.shard"), F.col("__p.pass"), F.col("__id")).alias("__key"))
    drawn = F.xxhash64(F.lit(seed), docs["text"])
    unnamed = docs.where(docs["doc_id"].isNull()).select("*", F.pmod(drawn, F.lit(shards)).cast("int").alias("__shard"), drawn.alias("__key"))
    rows = joined.unionByName(unnamed)
    task = F.col("__shard") * tasks + F.pmod(F.xxhash64("__key"), F.lit(tasks)).cast("int")
    shuffled = rows.repartitionById(shards * tasks, task.cast("int")).sortWithinPartitions("__key")
    return shuffled.select(*docs.columns, *([F.col("__shard").alias("mix_shard")] if with_shard else []))
