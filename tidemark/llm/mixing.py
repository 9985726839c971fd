"""Mixing sources to target weights by Pareto order sampling.

Each source gets a target in words. Inside a source every document has an appeal, by default its order of magnitude in words
(`appeal`), and an expected number of copies in proportion to it, MOST at most, such that the expected words of all of
them are the target. The whole part are certain copies, the rest is an inclusion probability p, other for each class of appeal. For
the rest every document draws u from its id and is ranked by its random odds u / (1 - u) over
its inclusion odds p / (1 - p); the documents of lowest rank are taken until the words of the
target are reached: a sample of fixed size in words with unequal probabilities.

No source is sorted in one task: ranks go to fine bins, whose words are counted before the
shuffle; the bin in which a source's target falls is cut into as many finer ones, and only the one of these in which it falls is ordered by
document: one part in 2 ** 28 of the range of ranks.

Defined results: null or wordless texts have size 0, take 0 words and stay in the corpus once; a null source is a source of its
own, the last; repeated rows are documents of their own with the same draw, cut between them as ties by size;
no words at all make every target 0; an empty table gives no rows. Texts of any length count whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemark.llm.common import MOST_ROWS, WORD, few_rows, packed, stored, table, unpacked

SHARE, MOST, WEIGHTS, SEED, BINS = 1.5, 2.0, (3, 1, 2), "mix-1", 1 << 14
#: Appeal of a document whose number of words has n binary digits: BASE + n. A text of a thousand words is about three times as likely as one of a single word.
BASE = 2


def draw(doc: Column, seed: str = SEED) -> Column:
    """A number in (0, 1) fixed by the document and the seed: the first 48 bits of an MD5."""
    text = F.concat(F.lit(f"{seed}|"), F.coalesce(doc.cast("string"), F.lit("")))
    return (F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("double") + 0.5) / F.lit(float(1 << 48))


def targets(sizes: DataFrame, share: float = SHARE, most: float = MOST, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """(source, source_size, target) from (source, size): a share of all words by weight, no target above `most` times its source.

    What a full source cannot take goes to the others by weight until none is above. That ends at one
    level v with target = min(cap, v * weight). Sources in order of cap / weight fill up one after the other, so
    v follows from sums over that order. The windows have one row for each source.
    """
    by = sizes.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"))
    number = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (number % len(weights) + 1).cast("int"))
    by = by.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(float(most)))
    order = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before, after = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    everything = Window.partitionBy()
    total = F.sum("source_size").over(everything) * F.lit(float(share))
    # The level if this and all later sources are not full; it holds for the first source that it does not fill.
    level = (total - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after)
    by = by.withColumn("level", level).withColumn("open", F.col("level") * F.col("weight") < F.col("cap"))
    first = F.min(F.when(F.col("open"), F.struct(F.col("place"), F.col("level")))).over(everything)
    held = by.withColumn("place", F.row_number().over(order)).withColumn("held", first.getField("level"))
    target = F.when(F.col("held").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("held") * F.col("weight")))
    return held.select("source", "source_size", target.alias("target"))


def appeal(size: Column) -> Column:
    """The default appeal: few classes, so that a source's classes are a handful of rows."""
    return F.when(size > 0, BASE + F.length(F.bin(size))).otherwise(0)


def expected_copies(sizes: DataFrame, goals: DataFrame, most: float = MOST) -> DataFrame:
    """(source, appeal, expected, wanted, source_size, target): copies that a document of the class should get on average.

    Expected copies are min(most, c * appeal), with c such that their words are the source's target. Classes reach `most` in descending order of
    appeal, so that c follows from sums over that order. wanted: the target's words beyond all certain copies. sizes: (source, size, appeal), an
    integer of few distinct values; the windows have a row for each source and class.
    """
    by = sizes.where("size > 0").groupBy("source", "appeal").agg(F.sum("size").cast("long").alias("words"))
    goals = goals.select(F.col("source").alias("goal_source"), "source_size", "target")
    by = by.join(goals, F.col("source").eqNullSafe(F.col("goal_source"))).drop("goal_source")
    order = Window.partitionBy("source").orderBy(F.desc("appeal"))
    before = F.coalesce(F.sum("words").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("double")
    after = F.sum(F.col("words") * F.col("appeal")).over(order.rowsBetween(Window.currentRow, Window.unboundedFollowing)).cast("double")
    by = by.withColumn("c", (F.col("target") - before * F.lit(float(most))) / after)
    whole = Window.partitionBy("source")
    # The first class that does not reach `most` gives c for it and all after it.
    open_ = F.max(F.when(F.col("c") * F.col("appeal") < F.lit(float(most)), F.struct("appeal", "c"))).over(whole)
    by = by.withColumn("open", open_.getField("c"))
    by = by.withColumn("expected", F.when(F.col("open").isNull(), F.lit(float(most))).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(float(most)), F.col("open") * F.col("appeal")))))
    certain = F.sum(F.floor("expected").cast("long") * F.col("words")).over(whole).cast("double")
    return by.withColumn("wanted", F.col("target") - certain).select("source", "appeal", "expected", "wanted", "source_size", "target")


def _ranked(rows: DataFrame, classes: DataFrame, seed: str) -> DataFrame:
    """rows (doc_id, source, size, appeal) with the columns of classes, `whole` copies and the `rank` for one more (null: no part is drawn)."""
    classes = classes.withColumnRenamed("source", "goal_source").withColumnRenamed("appeal", "goal_appeal")
    met = F.col("source").eqNullSafe(F.col("goal_source")) & (F.col("appeal") == F.col("goal_appeal"))
    rows = rows.join(few_rows(classes), met, "left").drop("goal_source", "goal_appeal")
    rows = rows.withColumn("whole", F.floor("expected").cast("long"))
    rest, u = F.col("expected") - F.floor("expected"), draw(F.col("doc_id"), seed)
    return rows.withColumn("rank", F.when((rest > 0) & (F.col("size") > 0), (u / (1 - u)) / (rest / (1 - rest))))


def _place() -> Column:
    """A row's place in its source's order; ties of rank go by doc_id (null first), then size."""
    return F.struct("rank", F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("doc"), "size")


def _bin(bins: int) -> Column:
    return F.floor(F.col("rank") / (1 + F.col("rank")) * bins)


def _edge(rows: DataFrame, bins: int) -> DataFrame:
    """(edge_source, edge_bin, before): the bin in which a source's wanted words end, and the words that come before it. rows: with `done`, words before all of them."""
    counts = rows.groupBy("source", _bin(bins).alias("bin")).agg(F.sum("size").alias("words"), F.first("wanted").alias("wanted"), F.first("done").alias("done"))
    running = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    counts = counts.withColumn("before", F.col("done") + F.sum("words").over(running) - F.col("words")).where("before <= wanted")
    return counts.groupBy("source").agg(F.max(F.struct("bin", "before")).alias("edge")).select(F.col("source").alias("edge_source"), F.col("edge.bin").alias("edge_bin"), F.col("edge.before").alias("before"))


def cuts(sizes: DataFrame, classes: DataFrame, seed: str = SEED) -> DataFrame:
    """(cut_source, edge_bin, last): the fine bin in which each source's sample ends, and the place of its last document there (null: none).

    One row for each source that draws a part. sizes: (doc_id, source, size, appeal).
    """
    hint = F.broadcast if classes.count() <= MOST_ROWS else lambda df: df  # what is joined has a row for each source
    rows = _ranked(sizes, classes, seed).where("rank is not null").select("doc_id", "source", "size", "rank", "wanted", F.lit(0).cast("long").alias("done"))
    near = _edge(rows, BINS)
    rows = rows.drop("done").join(hint(near), F.col("source").eqNullSafe(F.col("edge_source")) & (_bin(BINS) == F.col("edge_bin")))
    rows = rows.withColumnRenamed("before", "done").drop("edge_source", "edge_bin")
    edge = _edge(rows, BINS * BINS)
    rows = rows.join(hint(edge), F.col("source").eqNullSafe(F.col("edge_source")) & (_bin(BINS * BINS) == F.col("edge_bin")))
    order = Window.partitionBy("source").orderBy("rank", F.col("doc_id").asc_nulls_first(), "size").rowsBetween(Window.unboundedPreceding, 0)
    # The document that crosses the target is taken if that comes nearer to it.
    rows = rows.withColumn("upto", F.sum("size").over(order) + F.col("before")).where(F.col("upto") - F.col("size") / 2.0 <= F.col("wanted"))
    taken = rows.groupBy("source").agg(F.max(_place()).alias("last")).withColumnRenamed("source", "taken_source")
    return edge.join(taken, F.col("edge_source").eqNullSafe(F.col("taken_source")), "left").select(F.col("edge_source").alias("cut_source"), "edge_bin", "last")


def copies(rows: DataFrame, goals: DataFrame, classes: DataFrame, cut: DataFrame, seed: str = SEED) -> DataFrame:
    """rows (doc_id, source, size, appeal, ...) with source_size, target, `expected` and `copies`; joined with a row for each source and class, nothing else moves."""
    totals = goals.select(F.col("source").alias("goal_source"), "source_size", "target")
    ranked = _ranked(rows, classes.drop("source_size", "target"), seed)
    ranked = ranked.join(few_rows(totals), F.col("source").eqNullSafe(F.col("goal_source")), "left")
    ranked = ranked.join(few_rows(cut), F.col("source").eqNullSafe(F.col("cut_source")), "left")
    fine = _bin(BINS * BINS)
    within = (fine < F.col("edge_bin")) | (F.col("last").isNotNull() & (_place() <= F.col("last")))
    extra = F.coalesce((F.col("rank").isNotNull() & within).cast("long"), F.lit(0))
    return ranked.withColumn("copies", F.when(F.col("size") > 0, F.col("whole") + extra).otherwise(F.lit(1))).select(*rows.columns, "source_size", "target", "expected", "copies")


def mixed(sizes: DataFrame, rows: DataFrame | None = None) -> DataFrame:
    """`copies` of rows (sizes unless given) by the targets of sizes. Its small tables are written once."""
    goals = stored(targets(sizes), "mix-targets", few=True)
    classes = stored(expected_copies(sizes, goals), "mix-classes", few=True)
    return copies(sizes if rows is None else rows, goals, classes, stored(cuts(sizes, classes), "mix-cuts", few=True))


def sized(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """doc_id, source, words and appeal of each document, written once: the texts are read a single time."""
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    return stored(docs.select("doc_id", "source", size.alias("size")).withColumn("appeal", appeal(F.col("size")).cast("long")), "mix-sizes")


def op3_pareto_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mix of all documents: words each gives, repeats counted."""
    done = mixed(sized(spark, table(spark, sf_dir, "documents")))
    return done.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "source")


def pipeline_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix as documents: one row for each copy taken; wordless documents, which weigh nothing, stay once."""
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    keep = ("doc_id", "source", "text")
    rows = packed(docs, *keep).withColumn("size", size).withColumn("appeal", appeal(F.col("size")).cast("long"))
    every = mixed(sized(spark, docs), rows).where("copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return unpacked(every, docs, *keep)


ORACLE_MIX = r"""
WITH sizes AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM {documents}
), by_source AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sizes GROUP BY source
), weighed AS (
  SELECT source, source_size, source_size * 2.0::DOUBLE AS cap,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS weight
  FROM by_source
), levels AS (
  SELECT *, ((SELECT sum(source_size) FROM by_source)::DOUBLE * 1.5::DOUBLE
      - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0::DOUBLE))
      / sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM weighed
), held AS (
  SELECT (SELECT level FROM levels WHERE level * weight < cap ORDER BY cap / weight, source NULLS LAST LIMIT 1) AS v
), goals AS (
  SELECT source, source_size, CASE WHEN v IS NULL THEN cap ELSE least(cap, v * weight) END AS target FROM levels, held
), classed AS (
  SELECT doc_id, source, size, CASE WHEN size > 0 THEN 2 + length(bin(size)) ELSE 0 END AS appeal FROM sizes
), classes AS (
  SELECT c.source, c.appeal, c.words, g.target,
         (g.target - coalesce(sum(c.words) OVER (PARTITION BY c.source ORDER BY c.appeal DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE * 2.0::DOUBLE)
         / sum(c.words * c.appeal) OVER (PARTITION BY c.source ORDER BY c.appeal DESC ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)::DOUBLE AS c
  FROM (SELECT source, appeal, CAST(sum(size) AS BIGINT) AS words FROM classed WHERE size > 0 GROUP BY source, appeal) c JOIN goals g ON c.source IS NOT DISTINCT FROM g.source
), scaled AS (
  SELECT *, arg_max(c, appeal) FILTER (WHERE c * appeal < 2.0::DOUBLE) OVER (PARTITION BY source) AS open FROM classes
), averages AS (
  SELECT source, appeal, words, target, CASE WHEN open IS NULL THEN 2.0::DOUBLE ELSE greatest(0.0::DOUBLE, least(2.0::DOUBLE, open * appeal)) END AS expected FROM scaled
), shares AS (
  SELECT *, target - (sum(CAST(floor(expected) AS BIGINT) * words) OVER (PARTITION BY source))::DOUBLE AS wanted FROM averages
), ranked AS (
  SELECT c.doc_id, c.source, c.size, g.source_size, g.target, floor(s.expected) AS whole, s.expected - floor(s.expected) AS rest, s.wanted,
         (CAST(('0x' || substr(md5('mix-1|' || c.doc_id), 1, 12)) AS BIGINT)::DOUBLE + 0.5) / 281474976710656.0::DOUBLE AS u
  FROM classed c JOIN goals g ON c.source IS NOT DISTINCT FROM g.source LEFT JOIN shares s ON c.source IS NOT DISTINCT FROM s.source AND c.appeal = s.appeal
), drawn AS (
  SELECT *, CASE WHEN rest > 0 AND size > 0 THEN (u / (1 - u)) / (rest / (1 - rest)) END AS rank FROM ranked
), summed AS (
  SELECT *, sum(size) FILTER (WHERE rank IS NOT NULL) OVER (PARTITION BY source ORDER BY rank NULLS LAST, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM drawn
)
SELECT doc_id, size, source_size, target,
       CAST(CASE WHEN size > 0 THEN size * (whole + CASE WHEN rank IS NOT NULL AND upto - size / 2.0::DOUBLE <= wanted THEN 1 ELSE 0 END) ELSE 0 END AS BIGINT) AS taken, source
FROM summed
"""
