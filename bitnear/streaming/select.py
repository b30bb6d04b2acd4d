"""Selects over streams: stream codes against a static index, duplicates within a watermark, and the insert buffer."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bitnear.functions.codes import hamming, lit
from bitnear.operators.baselines import table_masks
from bitnear.operators.encoders import encode_features
from bitnear.operators.index import CodeIndex
from bitnear.operators.maintenance import MaintainedIndex
from bitnear.operators.search import select_batch
from bitnear.sources.staging import staged

EVENT_SCALES = {"value": 500.0, "user_id": 200.0, "kind": 5.0, "k": 100.0}


def coded_events(events: DataFrame, bits: int = 32, encode: Callable[..., DataFrame] = encode_features) -> DataFrame:
    """``event_id, at, event_type, code`` of event rows, batch or stream; ``encode`` may be ``encode_features_batched``."""
    kind = F.pmod(F.conv(F.substring(F.md5("event_type"), 1, 8), 16, 10).cast("long"), F.lit(5))
    rows = events.withColumn("kind", kind).withColumn("k", F.get_json_object("props", "$.k").cast("double"))
    coded = encode(rows, EVENT_SCALES, bits, seed=3)
    return coded.select("event_id", F.col("ts").cast("timestamp").alias("at"), "event_type", "code")


def stream_select(stream: DataFrame, index: CodeIndex, h: int) -> DataFrame:
    """``query_id, id, dist`` for every stream row ``(query_id, code)``: stateless joins with the static index.

    The roots are counted and sent; an index with more of them than may be sent has to be built deeper.
    """
    index = index if index.sizes else index.ready()
    if not index.small("roots"):
        raise ValueError("too many roots to send; build the index with more levels")
    return select_batch(index, stream, h)


def window_counts(matches: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Matches per window and type of rows ``(at, event_type)``; rows later than the watermark are dropped."""
    return matches.withWatermark("at", late).groupBy(F.window("at", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("window_start"), "event_type", "n")


def first_of_code(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """The first row of each code within the watermark (exact duplicates go)."""
    return stream.withWatermark("at", late).dropDuplicatesWithinWatermark(["code"])


def _slot(seconds: int) -> Column:
    return F.floor(F.unix_micros("at") / F.lit(1_000_000 * max(1, seconds))).cast("long")


def _blocks(masks: list[int]) -> Column:
    return F.array(*[F.struct(F.lit(k).alias("table_no"), F.col("code").bitwiseAND(lit(m)).alias("key")) for k, m in enumerate(masks)])


def _first_block(masks: list[int]) -> Column:
    return F.coalesce(*[F.when(F.col("left_code").bitwiseXOR(F.col("right_code")).bitwiseAND(lit(m)) == 0, F.lit(k)) for k, m in enumerate(masks)])


def near_in_time(left: DataFrame, right: DataFrame, bits: int, h: int, seconds: int, crowd: int = 4096) -> DataFrame:
    """``left_id, right_id, dist`` of rows within ``h`` bits and ``seconds`` of each other; batch, or two streams.

    Equality on slots of ``seconds`` (a row meets its own slot and the two beside it) carries the join; the time bound and
    the distance are what is left to check.  Slots of more than ``crowd`` rows join by blocks of the code besides, where
    these spare half of the pairs, and groups of more than ``crowd`` rows are dealt to several tasks.  Streams, whose slots
    can't be counted, join by blocks everywhere.
    """
    if left.isStreaming or right.isStreaming:
        return _near_streams(left, right, bits, h, seconds)
    masks = table_masks(bits, h + 1, h)

    def sided(df: DataFrame, side: str, slots: Column) -> DataFrame:
        known = df.where("code is not null and at is not null")
        return known.select(F.col("event_id").alias(f"{side}_id"), F.unix_micros("at").alias(f"{side}_at"), "code", slots.alias(f"{side}_slot"))

    a, b = sided(left, "left", _slot(seconds)), sided(right, "right", F.explode(F.sequence(_slot(seconds) - 1, _slot(seconds) + 1)))
    on = ["slot"]
    crowded = staged(a.groupBy(F.col("left_slot").alias("slot")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > crowd), "crowded")
    if not crowded.isEmpty():
        on += ["no", "key", "piece"]
        blocked, groups = _crowds(a, crowded, masks, crowd)
        a, b = (_dealt(x, side, blocked, groups, masks) for x, side in ((a, "left"), (b, "right")))
    a, b = a.withColumnRenamed("code", "left_code"), b.withColumnRenamed("code", "right_code")
    span, near = F.lit(1_000_000 * seconds), hamming("left_code", "right_code")
    met = a.join(b, reduce(Column.__and__, [F.col(f"left_{k}") == F.col(f"right_{k}") for k in on]) & (near <= h) & (F.abs(F.col("right_at") - F.col("left_at")) <= span) & (F.col("left_id") != F.col("right_id")))
    if len(on) > 1:
        met = met.where((F.col("left_no") < 0) | (F.col("left_no") == _first_block(masks)))
    return met.select("left_id", "right_id", near.alias("dist"))


def _crowds(a: DataFrame, crowded: DataFrame, masks: list[int], crowd: int) -> tuple[DataFrame, DataFrame]:
    """``slot, blocked`` of crowded slots; ``slot, no, key, pieces`` of groups of more than ``crowd`` rows.

    Both only say how rows meet: any numbers give the same pairs.
    """
    codes = a.join(crowded.select(F.col("slot").alias("left_slot")), "left_slot", "left_semi").groupBy("left_slot", "code").agg(F.count(F.lit(1)).alias("n"))
    keyed = codes.select(F.col("left_slot").alias("slot"), "n", F.explode(_blocks(masks)).alias("t")).groupBy("slot", F.col("t.table_no").alias("no"), F.col("t.key").alias("key")).agg(F.sum("n").alias("n"))
    keyed = staged(keyed, "crowds")
    pairs = keyed.groupBy("slot").agg(F.sum(F.col("n").cast("double") * F.col("n")).alias("pairs"))
    slots = staged(crowded.join(pairs, "slot").select("slot", "n", (F.col("pairs") * 2 < F.col("n").cast("double") * F.col("n")).alias("blocked")), "slots")
    whole = slots.where("not blocked").select("slot", F.lit(-1).alias("no"), F.lit(0).cast("long").alias("key"), "n")
    groups = whole.unionByName(keyed.where(F.col("n") > crowd).join(slots.where("blocked"), "slot", "left_semi"))
    return slots.select("slot", "blocked"), staged(groups.select("slot", "no", "key", F.ceil(F.col("n") / crowd).alias("pieces")), "groups")


def _dealt(rows: DataFrame, side: str, blocked: DataFrame, groups: DataFrame, masks: list[int]) -> DataFrame:
    """Rows by ``slot, no, key, piece``: a left row goes to one piece of its group, a right row to each."""
    slot, no, key = (f"{side}_{k}" for k in ("slot", "no", "key"))
    alone = F.array(F.struct(F.lit(-1).alias("table_no"), F.lit(0).cast("long").alias("key")))
    rows = rows.join(blocked.withColumnRenamed("slot", slot), slot, "left").withColumn("t", F.explode(F.when(F.col("blocked"), _blocks(masks)).otherwise(alone)))
    rows = rows.select(f"{side}_id", f"{side}_at", "code", slot, F.col("t.table_no").alias(no), F.col("t.key").alias(key)).join(groups.toDF(slot, no, key, "pieces"), [slot, no, key], "left")
    pieces = F.coalesce("pieces", F.lit(1).cast("long"))
    piece = F.pmod(F.xxhash64(f"{side}_id"), pieces) if side == "left" else F.explode(F.sequence(F.lit(0).cast("long"), pieces - 1))
    return rows.withColumn(f"{side}_piece", piece).drop("pieces")


def _near_streams(left: DataFrame, right: DataFrame, bits: int, h: int, seconds: int) -> DataFrame:
    masks = table_masks(bits, h + 1, h)

    def keyed(df: DataFrame, side: str, slots: Column) -> DataFrame:
        return df.withColumn("slot", slots).select(F.col("event_id").alias(f"{side}_id"), F.col("at").alias(f"{side}_at"), F.col("code").alias(f"{side}_code"), F.col("slot").alias(f"{side}_slot"), F.explode(_blocks(masks)).alias("t")).select(f"{side}_id", f"{side}_at", f"{side}_code", f"{side}_slot", F.col("t.table_no").alias(f"{side}_no"), F.col("t.key").alias(f"{side}_key"))

    a, b = keyed(left, "left", _slot(seconds)), keyed(right, "right", F.explode(F.sequence(_slot(seconds) - 1, _slot(seconds) + 1)))
    span = F.expr(f"INTERVAL {seconds} SECONDS")
    met = a.join(b, (F.col("left_slot") == F.col("right_slot")) & (F.col("left_no") == F.col("right_no")) & (F.col("left_key") == F.col("right_key")) & (F.col("right_at") >= F.col("left_at") - span) & (F.col("right_at") <= F.col("left_at") + span))
    near = hamming("left_code", "right_code")
    return met.where((near <= h) & (F.col("left_no") == _first_block(masks)) & (F.col("left_id") != F.col("right_id"))).select("left_id", "right_id", near.alias("dist"))


def buffered_inserts(holder: list[MaintainedIndex], buffer_max: int) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` sink that inserts each micro-batch ``(id, code)`` and flushes a full buffer; the newest version is ``holder[0]``."""

    def sink(batch: DataFrame, _: int) -> None:
        rows = batch.select("id", "code").checkpoint()  # outlives the micro-batch; in spark.checkpoint.dir
        holder[0] = holder[0].insert(rows).flush(buffer_max)

    return sink
