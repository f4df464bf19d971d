"""Mixing sources to target weights, with DataFrame functions only.

Every document gets a hash-random key. Within each source the documents are ordered by that key; a prefix sum of
sizes, kept in two levels (key ranges, then rows of a range), tells how many words precede each document. A source's
budget buys whole epochs of the source and then the words of the order up to its remainder, to the word.

Edge cases: null text has size 0 and takes nothing; sources that are null form one source, ordered last; documents
without words belong to their source but never take; null ids are an id like others; repeated rows are separate documents
of equal key and share ranks by their order of size; an empty table gives no rows. Other columns, whatever their names, are
not read by ``mix``; ``mixed_documents`` returns them unchanged.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from proxgraph.llm.shared import pin, word_count

#: Rows that one key range is meant to hold, and key ranges in a range of ranges.
RANGE_ROWS = 4096
KEY_SPACE = 16**8


def random_key(seed: str, *parts: Column) -> Column:
    """Hex digest that orders documents at random and the same way in every run."""
    return F.md5(F.concat_ws(":", F.lit(seed), *[F.coalesce(p.cast("string"), F.lit("~")) for p in parts]))


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3), most: int = 3) -> DataFrame:
    """(source, source_size, source_rows, weight, target) from (source, size).

    Sources share the total by weight. A source stops at ``most`` times its size; in the order of
    ``most * size / weight`` the stopped ones form a prefix, so one ordered pass finds the water level.
    The table of sources is one row each; sums are pre-aggregated before it is ordered.
    """
    per_source = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("source_rows"))
    in_order = Window.orderBy(F.col("source").asc_nulls_last())
    position = (F.row_number().over(in_order) - 1) % len(weights)
    per_source = per_source.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (position + 1).cast("int")).cast("long"))
    by_level = Window.orderBy((F.lit(float(most)) * F.col("source_size") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = by_level.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    per_source = (
        per_source.withColumn("cap", F.lit(most) * F.col("source_size"))
        .withColumn("cap_before", F.coalesce(F.sum("cap").over(before), F.lit(0)))
        .withColumn("weight_before", F.coalesce(F.sum("weight").over(before), F.lit(0)))
        .withColumn("total", F.sum("source_size").over(everything))
        .withColumn("all_weight", F.sum("weight").over(everything))
        .withColumn("level", (F.col("total") - F.col("cap_before")).cast("double") / (F.col("all_weight") - F.col("weight_before")).cast("double"))
        .withColumn("stopped", F.col("level") * F.col("weight") >= F.col("cap"))
    )
    water = F.min(F.when(~F.col("stopped"), F.struct((F.lit(float(most)) * F.col("source_size") / F.col("weight")).alias("at"), F.col("level").alias("level")))).over(everything)
    return per_source.withColumn("target", F.when(F.col("stopped"), F.col("cap").cast("double")).otherwise(water.getField("level") * F.col("weight"))).select("source", "source_size", "source_rows", "weight", "target")


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix", weights: tuple[int, ...] = (1, 2, 3), most: int = 3, carry: tuple[str, ...] = ()) -> DataFrame:
    """One row per document: doc_id, source, key, size, source_size, target, before (words ahead in its source's order), taken.

    Columns named in ``carry`` pass through and break ties of the order; they must not be named like the result's. The key is
    that of the id and the text, so that rows of one repeated or missing id are dealt to all key ranges.
    """
    key = random_key(seed, F.col(id_col), F.md5(F.coalesce(F.col(text_col), F.lit(""))))
    sized = pin(docs.select(*carry, F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"), key.alias("key"), word_count(F.col(text_col)).alias("size")))
    targets = source_targets(sized, weights, most)
    spread = F.conv(F.substring("key", 1, 8), 16, 10).cast("long")
    same_source = F.col("d.source").eqNullSafe(F.col("t.source"))
    # The table of targets has a row per source: broadcast only if Spark finds it small, else a shuffled join that AQE splits.
    placed = sized.alias("d").join(targets.alias("t"), same_source).select("d.*", "t.source_size", "t.source_rows", "t.target")
    ranges = F.greatest(F.lit(1), F.ceil(F.col("source_rows") / RANGE_ROWS))
    placed = placed.withColumn("slot", F.floor(spread * ranges / KEY_SPACE))
    slots = placed.groupBy("source", "slot").agg(F.sum("size").alias("slot_size"))
    ahead = Window.partitionBy("source").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    slots = slots.withColumn("slot_before", F.coalesce(F.sum("slot_size").over(ahead), F.lit(0))).select(F.col("source").alias("s_source"), F.col("slot").alias("s_slot"), "slot_before")
    placed = placed.join(slots, F.col("source").eqNullSafe(F.col("s_source")) & (F.col("slot") == F.col("s_slot")))
    inside = Window.partitionBy("source", "slot").orderBy("key", "doc_id", "size", *carry).rowsBetween(Window.unboundedPreceding, -1)
    placed = placed.withColumn("before", F.col("slot_before") + F.coalesce(F.sum("size").over(inside), F.lit(0)))
    budget = F.floor(F.col("target") + F.lit(1e-6))
    epochs = F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(F.lit(0))
    placed = placed.withColumn("epochs", epochs).withColumn("rest", budget - F.col("epochs") * F.col("source_size"))
    last = F.least(F.col("size"), F.greatest(F.lit(0), F.col("rest") - F.col("before")))
    return placed.withColumn("taken", (F.col("epochs") * F.col("size") + last).cast("long")).select("doc_id", "source", "key", "size", "source_size", "target", "before", "epochs", "rest", "taken", *carry)


def mixed_documents(docs: DataFrame, seed: str = "mix", weights: tuple[int, ...] = (1, 2, 3), most: int = 3) -> DataFrame:
    """The documents of the mix, whole, one row per epoch that takes them; the document at the cut is in if at least half of it fits.

    A row is known by a digest of all its columns, so ids may be null or repeated; rows of equal digest are equal and share their copies.
    """
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    digest = F.md5(F.to_json(row)).alias("__row")
    plan = mix(docs.select(digest, "doc_id", "text", "source"), seed=seed, weights=weights, most=most, carry=("__row",))
    last = F.when((F.col("size") > 0) & (F.col("before") + F.ceil(F.col("size") / 2) <= F.col("rest")), 1).otherwise(0)
    plan = plan.withColumn("copies", F.col("epochs") + last).groupBy("__row").agg(F.sum("copies").alias("__copies")).where("__copies > 0")
    different = docs.select(digest, row.alias("__doc")).groupBy("__row").agg(F.first("__doc").alias("__doc"))
    copies = different.join(plan, "__row").select("__doc", F.explode(F.sequence(F.lit(1), F.col("__copies").cast("int"))).alias("__epoch"))
    return copies.select("__doc.*")


ORACLE = r"""
WITH sized AS (SELECT doc_id, source, md5('mix:' || coalesce(doc_id::VARCHAR, '~') || ':' || md5(coalesce(text, ''))) AS key, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents),
per AS (SELECT source, sum(size)::BIGINT AS source_size, count(*) AS n FROM sized GROUP BY source),
weighed AS (SELECT *, ((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::BIGINT AS weight FROM per),
sums AS (SELECT *, 3 * source_size AS cap, sum(source_size) OVER ()::BIGINT AS total, sum(weight) OVER ()::BIGINT AS all_weight,
  coalesce(sum(3 * source_size) OVER b, 0)::BIGINT AS cap_before, coalesce(sum(weight) OVER b, 0)::BIGINT AS weight_before
  FROM weighed WINDOW b AS (ORDER BY 3.0::DOUBLE * source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
levels AS (SELECT *, (total - cap_before)::DOUBLE / (all_weight - weight_before)::DOUBLE AS level FROM sums),
water AS (SELECT arg_min(level, 3.0::DOUBLE * source_size / weight) AS w FROM levels WHERE level * weight < cap),
targets AS (SELECT source, source_size, CASE WHEN level * weight >= cap THEN cap::DOUBLE ELSE (SELECT w FROM water) * weight END AS target FROM levels),
ahead AS (SELECT d.doc_id, d.size, t.source_size, t.target,
  coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.key, d.doc_id NULLS FIRST, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
  FROM sized d JOIN targets t ON d.source IS NOT DISTINCT FROM t.source),
budget AS (SELECT *, floor(target + 1e-6)::BIGINT AS budget, CASE WHEN source_size > 0 THEN floor(target + 1e-6)::BIGINT // source_size ELSE 0 END AS epochs FROM ahead)
SELECT doc_id, size, source_size, target, (epochs * size + least(size, greatest(0, budget - epochs * source_size - before)))::BIGINT AS taken FROM budget
"""
