"""Several queryable attributes: low-dimensional histograms, a full-dimensional estimate from them, and layouts."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidemark.config import BinSpec, EngineConfig
from tidemark.functions.lineage import cut, stored
from tidemark.functions.noise import laplace, one_draw_bound, rounded
from tidemark.operators import layout, synopsis
from tidemark.operators.ranks import small


def marginals(df: DataFrame, groups: list[list[str]], sizes: dict[str, int], cfg: EngineConfig) -> list[DataFrame]:
    """A noisy histogram (bins..., true_cnt, noisy) for each group of bin columns; the groups share the budget. Cells without rows are measured too."""
    out = []
    for g in groups:
        grid = None
        for c in g:
            one = df.sparkSession.range(sizes[c]).select(F.col("id").cast("int").alias(c))
            grid = one if grid is None else grid.crossJoin(one)  # the domain, a public product of bins
        counts = df.groupBy(*g).agg(F.count("*").alias("true_cnt"))
        noise = rounded(laplace(len(groups) / cfg.epsilon, cfg.seed, F.lit("joint"), F.lit("+".join(g)), *[F.col(c) for c in g]))
        met = grid.join(counts, g, "left").fillna(0, ["true_cnt"])
        out.append(met.withColumn("noisy", F.col("true_cnt") + noise))
    return out


def full_domain(parts: list[tuple[list[str], DataFrame]], method: str = "product", rounds: int = 20) -> DataFrame:
    """(all bins..., est): the full-dimensional histogram from marginals (bins..., noisy).

    product: disjoint marginals as if independent. ipf: start from the uniform table over the joined marginals' cells and
    scale to each marginal in turn; marginals may share attributes.
    """
    clean = [(g, df.select(*g, F.greatest(F.lit(0), F.col("noisy")).cast("double").alias("w"))) for g, df in parts]
    table, have = None, []
    for g, df in clean:
        share = [c for c in g if c in have]
        one = df.withColumnRenamed("w", f"w{len(have)}")
        # Products of public domains, by intent.
        table = one if table is None else (table.join(one, share) if share else table.crossJoin(one))
        have += [c for c in g if c not in have]
    weights = [c for c in table.columns if c not in have]
    if method == "product":
        total = [clean[i][1].agg(F.sum("w").alias(f"t{i}")) for i in range(len(clean))]
        for t in total:
            table = table.crossJoin(F.broadcast(t))  # one row each
        est = F.col("t0")
        for i, w in enumerate(weights):
            est = est * F.when(F.col(f"t{i}") > 0, F.col(w) / F.col(f"t{i}")).otherwise(0.0)
        return table.select(*have, est.alias("est"))
    if method != "ipf":
        raise ValueError(method)
    now = table.select(*have, F.lit(1.0).alias("est"))
    for k in range(rounds):
        for g, df in clean:
            sums = now.groupBy(*g).agg(F.sum("est").alias("s")).join(df, g).select(*g, F.when(F.col("s") > 0, F.col("w") / F.col("s")).otherwise(0.0).alias("f"))
            now = now.join(sums, g).select(*have, (F.col("est") * F.col("f")).alias("est"))
        if k % 2:
            now = cut(now)
    return now


def encode_joint(bins: list[Column], sizes: list[int]) -> tuple[Column, BinSpec]:
    """One bin number for a tuple of bins (mixed radix), and its domain: the rest of the engine then works on it as on any attribute."""
    code, m = F.lit(0), 1
    for b, n in zip(bins, sizes):
        code, m = code * n + b, m * n
    return code.cast("int"), BinSpec.identity(0, m - 1)


@dataclass
class Copy:
    """One layout of all rows, by one low-dimensional histogram."""

    attributes: list[str]
    histogram: DataFrame  # (bins..., noisy), released
    index: DataFrame  # (bin, start_pos, end_pos), released; bin codes the attributes' bins
    rows: DataFrame  # (pos, bin, is_real, bins of all attributes, ...): as many in each bin as the histogram says, dummies among them
    waiting: DataFrame  # rows for which their bin has no room


@dataclass
class JointStore:
    """One copy of the rows for each low-dimensional histogram; a fetch goes through the copy with the fewest candidates and filters the rest."""

    copies: list[Copy]

    @classmethod
    def build(cls, rows: DataFrame, groups: list[list[str]], sizes: dict[str, int], cfg: EngineConfig, order: list[str]) -> "JointStore":
        """Lays rows (bins of all attributes, order columns, ...) out once for each group of attributes, each copy written to the shared folder."""
        out = []
        for g, hist in zip(groups, marginals(rows, groups, sizes, cfg)):
            code, spec = encode_joint([F.col(c) for c in g], [sizes[c] for c in g])
            hist = stored(hist.withColumn("bin", code), "joint-histogram")
            d = math.ceil(one_draw_bound(cfg.p, len(groups) / cfg.epsilon))
            targets = hist.select("bin", F.greatest(F.lit(0), F.col("noisy")).alias("target"))
            dummies = layout.make_dummies(hist.select("bin", F.lit(d).cast("long").alias("n")))
            pool = rows.withColumn("bin", code).withColumn("is_real", F.lit(True)).withColumn("serial", F.lit(0).cast("long")).unionByName(dummies, allowMissingColumns=True)
            fitted = stored(layout.fit_to_bins(pool, targets, [*order, "serial"], spill=False), "joint-copy")
            index = synopsis.bin_index(hist.select(F.lit(1).cast("long").alias("lo"), F.lit(1).cast("long").alias("hi"), "bin", F.col("noisy").alias("est")))
            drop = ("placed", "index_bin")
            out.append(Copy(g, hist.drop("bin"), index, fitted.where("placed").drop(*drop), fitted.where("not placed").drop(*drop)))
        return cls(out)

    def choose(self, conditions: dict[str, list[int]]) -> tuple[Copy | None, int]:
        """(the copy, candidate rows): by released counts only."""
        best, least = None, -1
        for copy in self.copies:
            usable = [c for c in copy.attributes if c in conditions]
            if not usable:
                continue
            hist = copy.histogram
            for c in usable:
                hist = hist.where(F.col(c).isin(conditions[c]))
            n = hist.agg(F.coalesce(F.sum(F.greatest(F.lit(0), F.col("noisy"))), F.lit(0))).first()[0]
            if best is None or n < least:
                best, least = copy, int(n)
        return best, least

    def fetch(self, conditions: dict[str, list[int]]) -> DataFrame:
        """Rows of the chosen copy's bins with `matches`: whether a row is real and the other conditions hold is checked on the fetched rows."""
        copy, _ = self.choose(conditions)
        if copy is None:
            raise ValueError("no copy has any of these attributes")
        wanted = copy.histogram
        for c in copy.attributes:
            if c in conditions:
                wanted = wanted.where(F.col(c).isin(conditions[c]))
        code, _ = encode_joint([F.col(c) for c in copy.attributes], self._sizes(copy))
        got = copy.rows.join(small(wanted.select(code.alias("bin"))), "bin", "left_semi")
        matches = F.col("is_real")
        for c, allowed in conditions.items():
            if c not in copy.attributes:
                matches = matches & F.col(c).isin(allowed)
        return got.withColumn("matches", F.coalesce(matches, F.lit(False)))

    def _sizes(self, copy: Copy) -> list[int]:
        """Sizes of the attributes' domains, from the histogram, which has every cell."""
        row = copy.histogram.agg(*[F.max(c) for c in copy.attributes]).first()
        return [n + 1 for n in row]
