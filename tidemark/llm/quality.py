"""Quality rules with thresholds that adapt to language and source, in DataFrame expressions only.

Each document gets counts (words, their characters, symbols, repeated lines, words in repeated windows, words equal
to the one before) and from them ratios in thousandths. For each language and source every ratio has a
quantile sketch: counts by bucket, exact below 64, then SUB buckets for each power of two. Such sketches
merge by adding counts, whatever the order, so the thresholds are the same at every run; a quantile is
off by at most one part in SUB. A ratio's threshold is its upper quantile plus a multiple of the spread between that and
the median, not below a floor: a group whose documents are alike loses none, outliers go. Junk of more than the upper share of a group
would lift its own threshold; a threshold is therefore no higher than where it would be if the ratios above the median spread as those
below it, which junk of less than half of a group does not move. Documents are then joined with their group's thresholds.
The SQL of `oracle` has no such limit: it gives the same verdicts as long as no threshold in use is above its floor.

Defined results: a null text has no words and fails the base rule; null languages and sources are groups of their
own; repeated rows get the same verdict; groups of fewer than LEAST documents, whose quantiles would be those of a few texts, take the thresholds of all documents;
an empty table gives no rows; texts of any length are measured whole; other columns pass through, but for those named like a measure, which are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemark.llm.common import packed, stored, table, unpacked

GRAM, SUB, LEAST = 8, 32, 50
MIN_WORDS, MOST_REPEATED = 20, 30

#: (ratio, upper quantile, multiple of the spread, floor): ratios are in thousandths.
RULES = [
    ("symbol_rate", 0.75, 4, 100),
    ("dup_line_rate", 0.75, 4, 500),
    ("repeat_rate", 0.75, 4, 300),
    ("stutter_rate", 0.75, 4, 300),
]

_WORDS = r"[\x20\x09-\x0D]+"


def _let(value: Column, body) -> Column:
    """body(x) with x evaluated once: Spark has no let, but a one-element array has a lambda."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _repeated_words(words: Column) -> Column:
    """Words covered by windows of GRAM words that occur twice or more in the array.

    Windows are compared by a 64-bit hash of their words' hashes. Most texts have no repeat, which a
    count of distinct hashes shows; only for others are (hash, start) pairs sorted. Covered words are then the sum over
    starts of the step to the next one, GRAM at most.
    """

    def covered(grams: Column) -> Column:
        def from_sorted(pairs: Column) -> Column:
            n = F.size(pairs)
            same = lambda i, j: F.get(pairs, i).getField("h") == F.get(pairs, j).getField("h")
            hit = F.filter(F.sequence(F.lit(0), n - 1), lambda i: F.coalesce(same(i, i - 1), F.lit(False)) | F.coalesce(same(i, i + 1), F.lit(False)))
            starts = F.array_sort(F.transform(hit, lambda i: F.get(pairs, i).getField("at")))
            return _let(starts, lambda s: F.aggregate(
                F.sequence(F.lit(0), F.size(s) - 1), F.lit(0).cast("long"),
                lambda acc, i: acc + F.least(F.lit(GRAM), F.coalesce(F.get(s, i + 1) - F.get(s, i), F.lit(GRAM))),
            ))

        pairs = F.array_sort(F.transform(grams, lambda h, i: F.struct(h.alias("h"), i.alias("at"))))
        return F.when(F.size(F.array_distinct(grams)) == F.size(grams), F.lit(0).cast("long")).otherwise(_let(pairs, from_sorted))

    def grams(hashes: Column) -> Column:
        at = lambda i, k: F.get(hashes, i + k)
        return F.transform(F.sequence(F.lit(0), F.size(hashes) - GRAM), lambda i: F.xxhash64(*[at(i, k) for k in range(GRAM)]))

    hashed = F.transform(words, lambda w: F.xxhash64(w))
    return F.when(F.size(words) <= GRAM, F.lit(0).cast("long")).otherwise(_let(hashed, lambda h: _let(grams(h), covered)))


def measures(df: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words (long), base_failed, and the ratios of RULES."""
    t = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(t, "\n"), lambda line: line.rlike(r"[^\x20\x09-\x0D]"))
    bare = F.translate(t, " \t\n\x0b\x0c\r", "")

    def counts(words: Column) -> Column:
        return F.struct(
            F.size(words).cast("long").alias("n_words"), _repeated_words(words).alias("n_repeat_words"),
            F.when(F.size(words) < 2, F.lit(0)).otherwise(F.size(F.filter(F.sequence(F.lit(1), F.size(words) - 1), lambda i: F.get(words, i) == F.get(words, i - 1)))).cast("long").alias("n_stutters"),
        )

    words = F.filter(F.split(t, _WORDS), lambda w: w != "")
    inner = F.struct(
        _let(words, counts).alias("w"), F.length(bare).cast("long").alias("word_chars"), F.regexp_count(t, F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        _let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("dup"))).alias("l"),
    )
    own = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", *[r[0] for r in RULES]]
    kept = [c for c in df.columns if c not in own]
    m = df.select(*kept, inner.alias("_m"))
    n, repeat = F.col("_m.w.n_words"), F.col("_m.w.n_repeat_words")
    rate = lambda part, whole: F.floor(part * 1000 / F.greatest(whole, F.lit(1))).cast("long")
    return m.select(
        *kept, n.alias("n_words"), F.col("_m.word_chars").alias("word_chars"), F.col("_m.n_symbols").alias("n_symbols"), F.col("_m.l.dup").alias("n_dup_lines"), repeat.alias("n_repeat_words"),
        ((n < MIN_WORDS) | (100 * repeat > MOST_REPEATED * n)).alias("base_failed"),
        rate(F.col("_m.n_symbols"), n).alias("symbol_rate"), rate(F.col("_m.l.dup"), F.col("_m.l.n")).alias("dup_line_rate"), rate(repeat, n).alias("repeat_rate"),
        rate(F.col("_m.w.n_stutters"), n).alias("stutter_rate"),
    )


def bucket(value: Column) -> Column:
    """The lowest value of the sketch's bucket that has the value."""
    shift = F.greatest(F.lit(0), F.length(F.bin(value)) - F.lit(6))
    return value - F.pmod(value, F.pow(F.lit(2), shift).cast("long"))


def sketches(measured: DataFrame) -> DataFrame:
    """(lang, source, rule, bucket, n): one sketch for each group and rule. base_failed documents are left out: they would only shift the thresholds."""
    pairs = F.array(*[F.struct(F.lit(i).alias("rule"), bucket(F.col(r[0])).alias("bucket")) for i, r in enumerate(RULES)])
    rows = measured.where("not base_failed").select("lang", "source", F.explode(pairs).alias("p")).select("lang", "source", "p.*")
    return rows.groupBy("lang", "source", "rule", "bucket").agg(F.count("*").alias("n"))


def merged(parts: DataFrame) -> DataFrame:
    """Sketches of several parts of a corpus, or of finer groups, as one."""
    return parts.groupBy("lang", "source", "rule", "bucket").agg(F.sum("n").alias("n"))


def thresholds(sketch: DataFrame) -> DataFrame:
    """(level, lang, source, <rule>...): the highest ratio allowed, for each group (level 0) and for all documents (level 1, null names)."""
    levels = F.explode(F.array(F.struct(F.lit(0).alias("level"), "lang", "source"), F.struct(F.lit(1).alias("level"), F.lit(None).cast("string").alias("lang"), F.lit(None).cast("string").alias("source"))))
    rows = sketch.select(levels.alias("g"), "rule", "bucket", "n").select("g.*", "rule", "bucket", "n").groupBy("level", "lang", "source", "rule", "bucket").agg(F.sum("n").alias("n"))
    by = Window.partitionBy("level", "lang", "source", "rule")
    rows = rows.withColumn("upto", F.sum("n").over(by.orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))).withColumn("total", F.sum("n").over(by))
    out = []
    for i, (name, upper, times, floor) in enumerate(RULES):
        quantile = lambda q: F.min(F.when((F.col("rule") == i) & (F.col("upto") >= F.col("total") * F.lit(q)), F.col("bucket")))  # noqa: B023, E731
        spread = quantile(upper) + times * (quantile(upper) - quantile(0.5))
        mirrored = quantile(0.5) + (times + 1) * (quantile(0.5) - quantile(1 - upper))
        out.append(F.greatest(F.lit(floor).cast("long"), F.least(spread, mirrored)).alias(f"most_{name}"))
    return rows.groupBy("level", "lang", "source").agg(*out, F.max("total").alias("n_docs"))


def verdicts(df: DataFrame, text: str = "text", keep_text: bool = True) -> DataFrame:
    """df with its measures, `failed` (names of rules, comma-joined) and `kept`.

    The measures, by far the most work, are written once, beside the text if it is kept; sketches and verdicts read what they need
    of that. No text is shuffled: what is joined has a row for each group.
    """
    measured = measures(df, text)
    measured = stored(measured if keep_text else measured.drop(text), "quality-measures")
    limits = stored(thresholds(sketches(measured)), "quality-thresholds", few=True)
    names = [f"most_{r[0]}" for r in RULES]
    group = limits.where((F.col("level") == 0) & (F.col("n_docs") >= LEAST)).select(F.col("lang").alias("g_lang"), F.col("source").alias("g_source"), *[F.col(n).alias(f"g_{n}") for n in names])
    everything = limits.where("level = 1").agg(*[F.max(n).alias(f"a_{n}") for n in names])
    met = measured.join(group, F.col("lang").eqNullSafe(F.col("g_lang")) & F.col("source").eqNullSafe(F.col("g_source")), "left").crossJoin(F.broadcast(everything))  # one row
    above = [F.when(F.col(r[0]) > F.coalesce(F.col(f"g_{n}"), F.col(f"a_{n}")), F.lit(r[0])) for r, n in zip(RULES, names)]
    failed = F.concat_ws(",", F.when(F.col("base_failed"), F.lit("base")), *above)
    drop = {"failed", "kept"}
    return met.select(*[c for c in measured.columns if c not in drop], failed.alias("failed"), (failed == "").alias("kept"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measures and verdict of every document."""
    found = verdicts(table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source"), keep_text=False)
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "failed")


_SPACED = r"[^\x20\x09-\x0D]"


def oracle(documents: str = "documents", columns: str = "doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, failed", where: str = "true") -> str:
    """The verdicts as SQL."""
    ratios = [f"CAST(floor({part} * 1000.0 / greatest({whole}, 1)) AS BIGINT) AS {name}" for (name, *_), part, whole in zip(RULES, ("n_symbols", "n_dup_lines", "n_repeat_words", "n_stutters"), ("n_words", "n_lines", "n_words", "n_words"))]
    pairs = " UNION ALL ".join(f"SELECT lang, source, {i} AS rule, {name} AS v FROM ratios WHERE NOT base_failed" for i, (name, *_) in enumerate(RULES))

    def most(i: int, upper: float, times: int, floor: int) -> str:
        q = lambda p: f"min(bucket) FILTER (WHERE rule = {i} AND upto >= total * CAST({p} AS DOUBLE))"
        return f"greatest({floor}, {q(upper)} + {times} * ({q(upper)} - {q(0.5)})) AS most_{RULES[i][0]}"

    limits = ", ".join(most(i, *r[1:]) for i, r in enumerate(RULES))
    above = ", ".join(f"CASE WHEN {n} > coalesce(g.most_{n}, a.most_{n}) THEN '{n}' END" for n, *_ in RULES)
    return rf"""
WITH docs AS (SELECT row_number() OVER () AS r, *, coalesce(text, '') AS t FROM {documents}
), word AS (
  SELECT r, unnest(ws) AS w, generate_subscripts(ws, 1) AS i FROM (SELECT r, regexp_extract_all(t, '{_SPACED}+') AS ws FROM docs)
), gram AS (
  SELECT r, i, w, lag(w) OVER o AS before, concat_ws(' ', {", ".join(["w", *[f"lead(w, {k}) OVER o" for k in range(1, GRAM)]])}) AS g, lead(w, {GRAM - 1}) OVER o IS NOT NULL AS whole
  FROM word WINDOW o AS (PARTITION BY r ORDER BY i)
), twice AS (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM gram WHERE whole
), step AS (SELECT r, lead(i) OVER (PARTITION BY r ORDER BY i) - i AS s FROM twice WHERE n > 1
), covered AS (SELECT r, CAST(sum(least({GRAM}, coalesce(s, {GRAM}))) AS BIGINT) AS n FROM step GROUP BY r
), counted AS (
  SELECT r, CAST(count(*) AS BIGINT) AS n_words, CAST(sum(length(w)) AS BIGINT) AS word_chars, CAST(count(*) FILTER (WHERE w = before) AS BIGINT) AS n_stutters FROM gram GROUP BY r
), line AS (SELECT r, unnest(string_split(t, chr(10))) AS l FROM docs
), lines AS (SELECT r, CAST(count(*) AS BIGINT) AS n, CAST(count(*) - count(DISTINCT l) AS BIGINT) AS dup FROM line WHERE regexp_matches(l, '{_SPACED}') GROUP BY r
), measured AS (
  SELECT d.*, coalesce(n_words, 0) AS n_words, coalesce(word_chars, 0) AS word_chars, CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols,
         coalesce(lines.dup, 0) AS n_dup_lines, coalesce(covered.n, 0) AS n_repeat_words, coalesce(n_stutters, 0) AS n_stutters, coalesce(lines.n, 0) AS n_lines
  FROM docs d LEFT JOIN counted USING (r) LEFT JOIN covered USING (r) LEFT JOIN lines USING (r)
), ratios AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MOST_REPEATED} * n_words AS base_failed, {", ".join(ratios)} FROM measured
), pairs AS ({pairs}
), sketch AS (
  SELECT lang, source, rule, v - v % CAST(2 ** greatest(0, length(bin(v)) - 6) AS BIGINT) AS bucket, count(*) AS n FROM pairs GROUP BY ALL
), levels AS (
  SELECT 0 AS level, lang, source, rule, bucket, n FROM sketch UNION ALL SELECT 1, NULL, NULL, rule, bucket, sum(n) FROM sketch GROUP BY rule, bucket
), running AS (
  SELECT *, sum(n) OVER (PARTITION BY level, lang, source, rule ORDER BY bucket) AS upto, sum(n) OVER (PARTITION BY level, lang, source, rule) AS total FROM levels
), limits AS (SELECT level, lang, source, {limits}, max(total) AS n_docs FROM running GROUP BY level, lang, source
), judged AS (
  SELECT m.*, concat_ws(',', CASE WHEN base_failed THEN 'base' END, {above}) AS failed
  FROM ratios m LEFT JOIN limits g ON g.level = 0 AND g.n_docs >= {LEAST} AND g.lang IS NOT DISTINCT FROM m.lang AND g.source IS NOT DISTINCT FROM m.source
  LEFT JOIN limits a ON a.level = 1
)
SELECT {columns} FROM (SELECT *, failed = '' AS kept FROM judged) WHERE {where}
"""


def pipeline_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules keep."""
    keep = ("text", "lang", "source")
    return unpacked(verdicts(packed(docs, *keep)).where("kept"), docs, *keep)
