"""Mixing sources to target weights by capped water-filling.

Targets share a total by weight; a source stops at `epochs` times its size, and what it leaves goes to the
others by weight until none is above its cap. Each document is then repeated floor(target / size) times, and
a seeded order of the source's documents fills the rest; the document at the border gives its first words.

Defined cases: a null text has size 0; a null source is a source of its own, last in order; sources of size 0
have target 0; an empty table gives an empty mix; repeated rows count and are taken each for itself; ties of
the seeded order are broken by doc_id and size, and rows alike in all three are interchangeable. Other columns
are ignored by the plan and kept by `repeat`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tuplesieve.llm.common import WORD, checkpointed

WEIGHTS = (5, 2, 1)
#: Rows of about 60 bytes; a longer table of sources is joined by shuffle.
MAX_BROADCAST_SOURCES = 100_000


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def with_weights(sources: DataFrame, weights=WEIGHTS) -> DataFrame:
    """Adds weight, which repeats over the sources in code point order, null last. Ranks come from a range
    partitioning and the partitions' counts, so no task holds all sources. sources must be checkpointed."""
    spread = checkpointed(sources.repartitionByRange(F.col("source").asc_nulls_last()).select("*", F.spark_partition_id().alias("_p")))
    counts = sorted((r["_p"], r["n"]) for r in spread.groupBy("_p").agg(F.count("*").alias("n")).collect())
    before, offsets = 0, []
    for p, n in counts:
        offsets.append((p, before))
        before += n
    offset = F.element_at(F.map_from_entries(F.array(*[F.struct(F.lit(p), F.lit(n)) for p, n in offsets] or [F.struct(F.lit(0), F.lit(0))])), F.col("_p"))
    rank = F.row_number().over(Window.partitionBy("_p").orderBy(F.col("source").asc_nulls_last())) - 1 + offset
    return spread.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (rank % len(weights) + 1).cast("int"))).drop("_p")


def water_fill(sources: DataFrame, epochs: int = 3) -> DataFrame:
    """source, source_size, weight -> also target. Each round is one aggregate: sources whose share of what is
    left exceeds their cap are clamped, until no further one does."""
    total = sources.agg(F.sum("source_size")).first()[0] or 0
    cap = F.col("source_size") * epochs
    clamped_size, free_weight = -1, sources.agg(F.sum("weight")).first()[0] or 0
    share = F.lit(0.0)
    left = total
    while free_weight:
        # Multiplying before dividing keeps sums exact and a source that is clamped once stays clamped.
        share = F.col("weight") * F.lit(left).cast("double") / F.lit(free_weight).cast("double")
        row = sources.agg(
            F.sum(F.when(share > cap, F.col("source_size"))).alias("s"),
            F.sum(F.when(share <= cap, F.col("weight"))).alias("w"),
        ).first()
        size = row["s"] or 0
        if size == clamped_size or (row["w"] or 0) == free_weight:
            break
        clamped_size, free_weight, left = size, row["w"] or 0, total - epochs * size
    if not free_weight:
        share = cap.cast("double")
    return sources.withColumn("target", F.least(share, cap.cast("double")))


def draw(doc_id: Column, seed: int) -> Column:
    """A seeded order of documents: 60 bits of md5, the same in any SQL engine."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("")))), 1, 15), 16, 10).cast("long")


def plan(docs: DataFrame, epochs: int = 3, seed: int = 42, bins: int = 4096, weights=WEIGHTS, keep: tuple[str, ...] = ()) -> DataFrame:
    """One row per row of docs: doc_id, source, size, source_size, target, taken (and the columns in keep)."""
    sized = docs.select("doc_id", "source", size_of(F.col("text")).alias("size"), draw(F.col("doc_id"), seed).alias("_u"), *keep)
    if not keep:
        sized = checkpointed(sized)
    bin_of = F.floor(F.col("_u") / F.lit(float(1 << 60)) * bins).cast("int")
    per_bin = checkpointed(sized.groupBy("source", bin_of.alias("_bin")).agg(F.sum("size").alias("_words")))
    sources = water_fill(with_weights(per_bin.groupBy("source").agg(F.sum("_words").alias("source_size")), weights), epochs)
    sources = sources.withColumn("_whole", F.when(F.col("source_size") > 0, F.least(F.floor(F.col("target") / F.col("source_size")), F.lit(epochs))).otherwise(0).cast("long"))
    sources = sources.withColumn("_rest", F.round(F.col("target")).cast("long") - F.col("_whole") * F.col("source_size")).withColumnRenamed("source", "_s")
    # Within a source, whole bins are taken until one holds the border; only that bin is put in order.
    at = Window.partitionBy("source").orderBy("_bin").rowsBetween(Window.unboundedPreceding, -1)
    filled = per_bin.withColumn("_before", F.coalesce(F.sum("_words").over(at), F.lit(0))).join(sources, F.col("source").eqNullSafe(F.col("_s")))
    first_open = F.min(F.when(F.col("_before") + F.col("_words") > F.col("_rest"), F.struct("_bin", (F.col("_rest") - F.col("_before")).alias("_left"))))
    table = checkpointed(filled.groupBy("_s", "source_size", "target", "_whole").agg(first_open.alias("_open")).select("_s", "source_size", "target", "_whole", F.coalesce("_open._bin", F.lit(bins)).alias("_b"), F.coalesce("_open._left", F.lit(0)).alias("_left")))
    if table.count() <= MAX_BROADCAST_SOURCES:
        table = F.broadcast(table)
    joined = sized.withColumn("_bin", bin_of).join(table, F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    border = (F.col("_bin") == F.col("_b")) & (F.col("_left") > 0)
    inside = Window.partitionBy("source", "_bin").orderBy("_u", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    calm = joined.filter(~border).withColumn("_extra", F.when(F.col("_bin") < F.col("_b"), F.col("size")).otherwise(0))
    edge = joined.filter(border).withColumn("_extra", F.greatest(F.lit(0), F.least(F.col("size"), F.col("_left") - F.coalesce(F.sum("size").over(inside), F.lit(0)))))
    both = calm.unionByName(edge)
    return both.select("doc_id", "source", "size", "source_size", "target", (F.col("_whole") * F.col("size") + F.col("_extra")).cast("long").alias("taken"), *keep)


def digest(docs: DataFrame) -> DataFrame:
    return plan(docs).select("doc_id", "size", "source_size", "target", "taken")


def first_words(text: Column, n: Column) -> Column:
    """The text up to the end of its n-th word."""
    hits = F.slice(F.regexp_extract_all(text, F.lit(WORD), F.lit(0)), F.lit(1), n)
    return F.array_join(hits, " ")


def repeat(docs: DataFrame, epochs: int = 3, seed: int = 42, whole: bool = False) -> DataFrame:
    """The mix itself: rows of docs (all columns), each as often as it is taken; a row taken in part comes with
    its first words, joined by one space, and a row that is not taken is absent. Documents without words stay once.
    whole: no row is cut; the border document of a source comes whole or not at all, whichever is nearer to the target."""
    columns = docs.columns
    # Other columns travel under names that clash with none of the plan's.
    aside = {c: f"_c{k}" for k, c in enumerate(columns) if c not in ("doc_id", "source", "text")}
    renamed = docs.select("doc_id", "source", "text", *[F.col(c).alias(n) for c, n in aside.items()])
    mixed = plan(renamed, epochs, seed, keep=("text", *aside.values()))
    size, taken = F.col("size"), F.col("taken")
    if whole:
        # At half of its words it stays: the target is as near with it as without it.
        taken = (F.floor((2 * taken + size) / (2 * F.greatest(size, F.lit(1)))) * size).cast("long")
    parts = F.when(size == 0, F.array(size)).otherwise(F.filter(F.concat(F.array_repeat(size, F.floor(taken / F.greatest(size, F.lit(1))).cast("int")), F.array(taken % F.greatest(size, F.lit(1)))), lambda n: n > 0))
    out = mixed.withColumn("_n", F.explode(parts))
    out = out.withColumn("text", F.when(F.col("_n") < size, first_words(F.col("text"), F.col("_n").cast("int"))).otherwise(F.col("text")))
    if "n_chars" in aside:
        out = out.withColumn(aside["n_chars"], F.coalesce(F.length("text").cast("long"), F.col(aside["n_chars"])))
    return out.select(*[F.col(aside.get(c, c)).alias(c) for c in columns])


#: The contract's result in DuckDB. Clamped sources are those before the first, by cap per weight, whose
#: share of what is left fits.
ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5('42:' || coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS u
  FROM documents),
ranked AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS k
  FROM sized GROUP BY source),
weighted AS (SELECT *, CASE k % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM ranked),
ordered AS (
  SELECT *, coalesce(sum(source_size) OVER w, 0) AS clamped, sum(weight) OVER () - coalesce(sum(weight) OVER w, 0) AS free,
         sum(source_size) OVER () AS total
  FROM weighted WINDOW w AS (ORDER BY 3.0 * source_size / weight, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
level AS (
  SELECT min_by((total - 3 * clamped)::DOUBLE, clamped) AS remaining, max(free)::DOUBLE AS free FROM ordered
  WHERE weight * (total - 3 * clamped)::DOUBLE / free::DOUBLE <= 3 * source_size),
targeted AS (
  SELECT source, source_size, CASE WHEN free IS NULL THEN 3.0 * source_size ELSE least(weight * remaining / free, 3.0 * source_size) END AS target
  FROM weighted, level),
repeated AS (
  SELECT *, CASE WHEN source_size > 0 THEN least(floor(target / source_size), 3) ELSE 0 END::BIGINT AS whole FROM targeted),
placed AS (
  SELECT d.doc_id, d.size, r.source_size, r.target, r.whole,
         round(r.target)::BIGINT - r.whole * r.source_size
           - coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY u, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS remaining
  FROM sized d JOIN repeated r ON d.source IS NOT DISTINCT FROM r.source)
SELECT doc_id, size, source_size, target::DOUBLE AS target, (whole * size + greatest(0, least(size, remaining)))::BIGINT AS taken FROM placed
"""
