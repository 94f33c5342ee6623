"""Mixing sources to target weights by a low-discrepancy schedule, DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_perturb.llm.common import SPACE, col, fresh, written

#: The weights by source order, the share of all words that the mix takes, the most passes over a source.
WEIGHTS = (5, 2, 1)
TOTAL_SHARE = 1.5
PASSES = 2
#: Fixed value: 2**32 over the golden ratio, the step of the schedule's points.
STEP = 2654435769
_FULL = 1 << 32
_CELLS = 1024  # of 2**22 points each, for the equality part of the interval join
_RUN = 4096  # slots that are ranked together; rows of one range of digests that are summed up together


def words_in(text: Column) -> Column:
    """The words of a text, in order; a null text has none."""
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(f"[^{SPACE}]+"), F.lit(0))


def sized(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", keep_text: bool = False) -> DataFrame:
    """doc_id, source, size in words (null text: 0), place: a number below 2**32 from the id's digest; row_no; text too
    if asked for."""
    digest = F.md5(F.coalesce(col(id_col).cast("string"), F.lit("")).cast("binary"))
    return written(
        df.select(
            col(id_col).alias("doc_id"),
            col(source_col).alias("source"),
            F.coalesce(F.regexp_count(col(text_col), F.lit(f"[^{SPACE}]+")), F.lit(0)).cast("long").alias("size"),
            F.conv(F.substring(digest, 1, 8), 16, 10).cast("long").alias("place"),
            F.monotonically_increasing_id().alias("row_no"),
            *([col(text_col).alias("text")] if keep_text else []),
        ),
        "mix-sizes",
    )


def source_targets(sizes: DataFrame) -> DataFrame:
    """One row per source: source, no, weight, source_size, target, lo, hi.

    Sources are numbered by code point, null last. Targets share ``TOTAL_SHARE`` of all words by weight; a source
    stops at ``PASSES`` times its size and the others share what it leaves. Found in closed form: with the sources in
    order of size over weight, the full ones come first. [lo, hi) is the source's part of 2**32 schedule points.
    """
    by_source = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    no = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    s = by_source.withColumn("no", no).withColumn("weight", F.element_at(F.array(*map(F.lit, WEIGHTS)), ((F.col("no") - 1) % len(WEIGHTS) + 1).cast("int")))
    everything = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    upward = Window.orderBy((F.col("source_size") / F.col("weight")).asc(), "no")
    s = (
        s.withColumn("total", F.sum("source_size").over(everything))
        .withColumn("full_before", F.coalesce(F.sum("source_size").over(upward.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) * PASSES)
        .withColumn("weight_from", F.sum("weight").over(upward.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("full", F.col("source_size") * PASSES * F.col("weight_from") <= F.col("weight") * (F.col("total") * TOTAL_SHARE - F.col("full_before")))
        .withColumn("left", F.col("total") * TOTAL_SHARE - F.coalesce(F.sum(F.when(F.col("full"), F.col("source_size") * PASSES)).over(everything), F.lit(0)))
        .withColumn("open_weight", F.sum(F.when(~F.col("full"), F.col("weight"))).over(everything))
        .withColumn("target", F.when(F.col("full"), (F.col("source_size") * PASSES).cast("double")).otherwise(F.col("weight") * F.col("left") / F.col("open_weight")))
    )
    running = F.sum("target").over(Window.orderBy("no").rowsBetween(Window.unboundedPreceding, 0))
    sum_all = F.col("total") * TOTAL_SHARE
    s = s.withColumn("hi", F.when(sum_all > 0, F.round(running / sum_all * _FULL)).otherwise(F.lit(0.0)).cast("long"))
    lo = F.coalesce(F.lag("hi").over(Window.orderBy("no")), F.lit(0).cast("long"))
    return s.withColumn("lo", lo).select("source", "no", "weight", "source_size", "target", "lo", "hi")


def point(slot: Column) -> Column:
    """slot * STEP mod 2**32, by halves of the slot, so that no product outgrows a long."""
    low = F.pmod(slot, F.lit(_FULL))
    high_part = F.pmod(F.shiftright(low, 16) * F.lit(STEP), F.lit(1 << 16)) * F.lit(1 << 16)
    return F.pmod(high_part + low.bitwiseAND(F.lit((1 << 16) - 1)) * F.lit(STEP), F.lit(_FULL))


def schedule(targets: DataFrame, n_slots: int) -> DataFrame:
    """(slot, no, rank): slot i has the golden-ratio point i * STEP mod 2**32, which falls in one source's interval;
    slots of a source are ranked in order. Ranks come from counts of runs of slots, so a hot source has no one task."""
    spark = targets.sparkSession
    parts = n_slots // 200_000 + 1
    slots = spark.range(0, n_slots, 1, parts).select(F.col("id").alias("slot"), point(F.col("id")).alias("point"))
    width = _FULL // _CELLS
    cells = targets.filter("hi > lo").select(
        "no", "lo", "hi", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))).alias("cell")
    )
    placed = slots.withColumn("cell", F.floor(F.col("point") / width)).join(cells, "cell").filter("point >= lo and point < hi").select(
        "slot", "no", F.floor(F.col("slot") / _RUN).alias("run")
    )
    within = placed.withColumn("at", F.row_number().over(Window.partitionBy("no", "run").orderBy("slot")) - 1)
    runs = placed.groupBy("no", "run").count()
    before = runs.withColumn("before", F.coalesce(F.sum("count").over(Window.partitionBy("no").orderBy("run").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return within.join(before.drop("count"), ["no", "run"]).select("slot", "no", (F.col("at") + F.col("before")).alias("rank"))


def placed_documents(sizes: DataFrame, targets: DataFrame, n_rows: int) -> DataFrame:
    """``sizes`` with no, source_size, target and start: the words of the source that come before, in digest order.

    Running sums are taken in two steps, over ranges of the digest and within each, so a hot source is spread. A range
    that rows of one id crowd is dealt to parts by row number and summed up part by part."""
    n_ranges = max(1, n_rows // 64)
    rows = sizes.join(targets.select("source", "no", "source_size", "target").withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    rows = rows.withColumn("range", F.floor(F.col("place") * n_ranges / _FULL))
    ranges = written(rows.groupBy("no", F.floor(F.col("range") / 64).alias("zone"), "range").agg(F.sum("size").alias("words"), F.count("*").alias("rows")), "mix-ranges")
    zones = ranges.groupBy("no", "zone").agg(F.sum("words").alias("zone_words"))
    zones = zones.withColumn("zone_before", F.coalesce(F.sum("zone_words").over(Window.partitionBy("no").orderBy("zone").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    ranges = ranges.withColumn("in_zone", F.coalesce(F.sum("words").over(Window.partitionBy("no", "zone").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    parts = F.ceil(F.col("rows") / _RUN).cast("int")
    offsets = ranges.join(zones, ["no", "zone"]).select("no", "range", (F.col("zone_before") + F.col("in_zone")).alias("offset"), parts.alias("parts"))
    keys = ["no", "range"]
    if offsets.filter("parts > 1").isEmpty():
        rows = rows.join(offsets.drop("parts"), keys)
    else:
        rows = rows.join(offsets, keys).withColumn("part", F.pmod(F.xxhash64("row_no"), F.col("parts")))
        own = rows.filter("parts > 1").groupBy("no", "range", "part").agg(F.sum("size").alias("words"))
        before = F.coalesce(F.sum("words").over(Window.partitionBy("no", "range").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        own = written(own.select("no", "range", "part", before.alias("own")), "mix-parts")
        keys = ["no", "range", "part"]
        rows = rows.join(own, keys, "left").withColumn("offset", F.col("offset") + F.coalesce("own", F.lit(0)))
    local = Window.partitionBy(*keys).orderBy("place", "doc_id", "size", "row_no").rowsBetween(Window.unboundedPreceding, -1)
    return rows.withColumn("inner", F.coalesce(F.sum("size").over(local), F.lit(0))).select(
        "row_no", "doc_id", "source", "no", "size", "source_size", "target", (F.col("offset") + F.col("inner")).alias("start")
    )


def _laid_out(sizes: DataFrame, max_block: int, block: int | None) -> tuple[DataFrame, DataFrame, int]:
    """(documents in their sources' streams, (slot, no, block) of the slots that take a block, words in a block)."""
    n_rows, total = sizes.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    block = block or max(1, min(max_block, total >> 18))
    targets = written(source_targets(sizes), "mix-targets")
    docs = written(placed_documents(sizes, targets, n_rows), "mix-docs")
    n_slots = -(-int(total * TOTAL_SHARE) // block)
    blocks = targets.select("no", F.ceil(F.col("source_size") / block).alias("n_blocks")).filter("n_blocks > 0")
    slots = schedule(targets, n_slots).join(blocks, "no").filter(F.col("rank") < F.col("n_blocks") * PASSES)
    return docs, slots.select("slot", "no", (F.col("rank") % F.col("n_blocks")).alias("block")), block


def _pieces(docs: DataFrame, block: int) -> DataFrame:
    """A row for each block that a document has words in: row_no, no, start, size, block, low, high (words of the
    stream that are the document's and in the block)."""
    end = F.col("start") + F.col("size")
    spans = F.sequence(F.floor(F.col("start") / block), F.floor((end - 1) / block))
    pieces = docs.filter("size > 0").select("row_no", "no", "start", "size", F.explode(spans).alias("block"))
    return pieces.withColumns({"low": F.greatest("start", F.col("block") * block), "high": F.least(end, (F.col("block") + 1) * block)})


def mix_report(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", max_block: int = 2048, block: int | None = None) -> DataFrame:
    """One row per row of ``df``: row_no, doc_id, size, source_size, target, taken, copies.

    Each source's documents, in digest order, are one stream of words, cut into equal blocks. Slots of the schedule
    take a source's blocks in turn, over and over; ``taken`` is the number of a document's words in taken blocks,
    repeats counted, and ``copies`` how often the block with its first word is taken. Blocks hold about 1/2**18 of
    all words, at most ``max_block`` (or ``block`` where given), so the taken words come within a few blocks of the target. A slot that would
    start a third pass over its source stays empty. Null texts and texts without words have size 0 and take 0 words;
    the null source is a source of its own; repeated rows are separate documents; other columns are not read. The
    result is the same in every run.
    """
    docs, slots, block = _laid_out(sized(df, id_col, text_col, source_col), max_block, block)
    times = written(slots.groupBy("no", "block").agg(F.count("*").alias("times")), "mix-times")
    first = F.col("low") == F.col("start")
    taken = (
        _pieces(docs, block)
        .join(times, ["no", "block"])
        .groupBy("row_no")
        .agg(F.sum((F.col("high") - F.col("low")) * F.col("times")).alias("taken"), F.sum(F.when(first, F.col("times"))).alias("copies"))
    )
    return docs.join(taken, "row_no", "left").select(
        "row_no", "doc_id", "source", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), F.coalesce("copies", F.lit(0)).cast("int").alias("copies")
    )


def mixed_stream(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", max_block: int = 2048, block: int | None = None) -> DataFrame:
    """The mix itself, in the schedule's order: slot, at, doc_id, source, first, words, text.

    A slot holds the block of shuffled words that it takes, and the block the pieces of documents in it: ``at`` is a
    piece's place in the block, ``first`` the number of its first word in the document, ``text`` its words, one blank
    between two. Rows come range by range of slots, sorted by (slot, at), so the files written from it are the mix.
    What each document gives is what :func:`mix_report` says of it. Documents without words are in no piece."""
    sizes = sized(df, id_col, text_col, source_col, keep_text=True)
    docs, slots, block = _laid_out(sizes, max_block, block)
    texts = sizes.filter("size > 0").select("row_no", "doc_id", "source", "text")
    low, start, end = F.col("start"), F.lit(0).cast("long"), F.col("start") + F.col("size")
    spans = F.sequence(F.floor(low / block), F.floor((end - 1) / block))

    def piece(words: Column, b: Column) -> Column:
        first, last = F.greatest(start, b * block - low), F.least(end, (b + 1) * block) - low
        text = F.array_join(F.slice(words, (first + 1).cast("int"), (last - first).cast("int")), " ")
        return F.struct(b.alias("block"), (low + first - b * block).alias("at"), first.alias("first"), (last - first).alias("words"), text.alias("text"))

    # the words are found once for each document, as the one element of an array
    pieces = F.transform(F.array(words_in(F.col("text"))), lambda words: F.transform(spans, lambda b: piece(words, b)))[0]
    cut = texts.join(docs.select("row_no", "no", "start", "size"), "row_no").select("doc_id", "source", "no", F.explode(pieces).alias("p")).select("doc_id", "source", "no", "p.*")
    mixed = cut.join(slots, ["no", "block"]).select("slot", "at", "doc_id", "source", "first", "words", "text")
    return mixed.repartitionByRange("slot").sortWithinPartitions("slot", "at")


def mix(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """Whole documents of ``df``, each as often as the block that holds its first word is taken (0 to 2 times), with
    all columns. Rows that repeat an id are treated alike: they share their copies' mean, rounded up."""
    copies = mix_report(df, id_col, text_col, source_col).groupBy("doc_id").agg(F.ceil(F.avg("copies")).cast("int").alias("n"))
    copies = written(copies.filter("n > 0"), "mix-copies")
    key, times, copy = fresh(df, "mix_id", "mix_n", "mix_k")
    side = copies.select(F.col("doc_id").alias(key), F.col("n").alias(times))
    rows = df.join(side, col(id_col).eqNullSafe(col(key)))
    return rows.withColumn(copy, F.explode(F.sequence(F.lit(1), col(times)))).select(*map(col, df.columns))
