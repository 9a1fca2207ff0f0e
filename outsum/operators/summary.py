"""The result of a search: patterns in order with support, rate, multiplier, gain and divergence."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.pattern import Pattern, match_any, matches, relation
from ..plans import scaling
from ..spec import FitOptions, SummarySpec

#: Columns of a stored summary beside its dimensions.
OWN = ("rank", "wild", "support", "ones", "rate", "lam", "gain", "kl", "pin_order", "pin_value")


@dataclass
class Summary:
    spec: SummarySpec
    patterns: list[Pattern]
    support: list[int]
    ones: list[int]
    lam: list[float]
    kl: list[float]
    gain: list[float] = field(default_factory=list)
    method: str = ""
    seconds: list[float] = field(default_factory=list)
    pinned: list = field(default_factory=list)
    residual: float = 0.0
    schema: T.StructType | None = None

    @classmethod
    def of(cls, cells: DataFrame, spec: SummarySpec, patterns: list[Pattern], fit: FitOptions | None = None, signatures: scaling.Signatures | None = None, **more) -> "Summary":
        """Support, rates and fitted multipliers of given patterns, from one pass (or from known signatures); kl of every prefix."""
        divergences, warm, report = [], None, None
        try:
            s = signatures or scaling.signatures(cells, spec, patterns, (fit or FitOptions()).max_signatures)
            support, ones = s.support, s.ones
            for k in range(1, len(patterns) + 1):
                part = scaling.Signatures(s.member[:, :k], s.n, s.n1)
                report = scaling.fit(part, fit, warm)
                warm = report.lam
                divergences.append(scaling.kl(part, report.u))
        except scaling.TooManySignatures:
            for k in range(1, len(patterns) + 1):
                report, support, ones, left = scaling.fit_table(cells, spec, patterns[:k], fit, warm)
                warm = report.lam
                divergences.append(left)
        return cls(
            spec, list(patterns), [int(x) for x in support], [int(x) for x in ones], report.lam.tolist() if report else [], divergences,
            pinned=report.pinned if report else [], residual=report.residual if report else 0.0, schema=cells.schema, **more,
        )

    @property
    def size(self) -> int:
        return len(self.patterns)

    @property
    def information_gain(self) -> float:
        """Divergence of the root alone minus that of the summary, in nats."""
        return self.kl[0] - self.kl[-1] if self.kl else 0.0

    def rates(self) -> list[float]:
        return [o / n if n else 0.0 for o, n in zip(self.ones, self.support)]

    def to_df(self, spark: SparkSession) -> DataFrame:
        kinds = {d: self.schema[d].dataType for d in self.spec.dims}
        fields = [T.StructField("rank", T.IntegerType()), T.StructField("wild", T.LongType()), *[T.StructField(d, kinds[d]) for d in self.spec.dims]]
        fields += [T.StructField("support", T.LongType()), T.StructField("ones", T.LongType())] + [T.StructField(c, T.DoubleType()) for c in ("rate", "lam", "gain", "kl")]
        gains = [float(g) for g in self.gain] + [0.0] * (self.size - len(self.gain))
        rows = [(i + 1, p.wild, *p.values, self.support[i], self.ones[i], self.rates()[i], float(self.lam[i]), gains[i], float(self.kl[i])) for i, p in enumerate(self.patterns)]
        return spark.createDataFrame(rows, T.StructType(fields))

    def render(self) -> str:
        """Markdown table with * for wildcards."""
        head = [*self.spec.dims, "rate", "support"]
        rows = [[*p.render(), f"{r:.3g}", str(n)] for p, r, n in zip(self.patterns, self.rates(), self.support)]
        return "\n".join("| " + " | ".join(r) + " |" for r in [head, ["---"] * len(head), *rows])

    def predict(self, df: DataFrame, name: str = "u") -> DataFrame:
        """``df`` with the belief of each row."""
        return df.withColumn(name, scaling.belief(self.spec, self.patterns, self.lam, self.pinned))

    def explain_row(self, df: DataFrame, name: str = "ranks") -> DataFrame:
        """``df`` with the ranks of the patterns that each row matches."""
        ranks = [F.when(matches(self.spec, p), F.lit(i + 1)) for i, p in enumerate(self.patterns)]
        return df.withColumn(name, F.array_compact(F.array(*ranks)))

    def _narrow(self) -> list[Pattern]:
        return [p for p in self.patterns if p.wild != self.spec.full]

    def covered(self, df: DataFrame) -> DataFrame:
        return df.filter(match_any(self.spec, self._narrow()))

    def uncovered(self, df: DataFrame) -> DataFrame:
        """Rows that only the root matches."""
        return df.filter(~match_any(self.spec, self._narrow()))

    def coverage(self, cells: DataFrame) -> DataFrame:
        c = match_any(self.spec, self._narrow())
        return cells.agg(F.sum("n").alias("n"), F.sum(F.when(c, F.col("n")).otherwise(0)).alias("covered"), F.sum(F.when(c, F.col("n1")).otherwise(0)).alias("covered_ones"))

    def overlap(self, cells: DataFrame) -> DataFrame:
        """(i, j, n): rows that match both of two patterns, i < j."""
        k = self.size
        pairs = [(i, j) for i in range(k) for j in range(i + 1, k)]
        if not pairs:
            return cells.sparkSession.createDataFrame([], "i int, j int, n long")
        sums = [F.sum(F.when(matches(self.spec, self.patterns[i]) & matches(self.spec, self.patterns[j]), F.col("n")).otherwise(0)) for i, j in pairs]
        rows = F.array(*[F.struct(F.lit(i + 1).alias("i"), F.lit(j + 1).alias("j"), s.alias("n")) for (i, j), s in zip(pairs, sums)])
        return cells.agg(rows.alias("a")).select(F.explode("a").alias("r")).select("r.*")

    def relations(self) -> list[tuple[int, int, str]]:
        return [(i + 1, j + 1, relation(p, q)) for i, p in enumerate(self.patterns) for j, q in enumerate(self.patterns) if i < j]

    def compare(self, other: "Summary") -> dict:
        mine, theirs = set(self.patterns), set(other.patterns)
        return {"both": len(mine & theirs), "only_this": len(mine - theirs), "only_other": len(theirs - mine), "gain_difference": self.information_gain - other.information_gain}

    def write(self, spark: SparkSession, path: str, format: str = "parquet") -> None:
        """Parquet or JSON; the order of dimensions goes with the column order, pins (their places and values) with the patterns."""
        pins = {j: (place, float(value)) for place, (j, value) in enumerate(self.pinned)}
        own = spark.createDataFrame([(i + 1, *pins.get(i, (None, None))) for i in range(self.size)], "rank int, pin_order int, pin_value double")
        out = self.to_df(spark).join(own, "rank").select("rank", "wild", *[F.col(f"`{d}`") for d in self.spec.dims], "support", "ones", "rate", "lam", "gain", "kl", "pin_order", "pin_value")
        rows = out.select("*", F.to_json(F.struct(F.lit(list(self.spec.dims)).alias("dims"), F.lit(self.schema.json() if self.schema else "").alias("schema"), F.lit(self.method).alias("method"))).alias("about"))
        rows.coalesce(1).write.format(format).save(path)

    @classmethod
    def read(cls, spark: SparkSession, path: str, format: str = "parquet", outcome: str = "v") -> "Summary":
        df = spark.read.format(format).load(path)
        about = json.loads(df.select("about").first()[0])
        dims = tuple(about["dims"])
        schema = T.StructType.fromJson(json.loads(about["schema"])) if about["schema"] else df.schema
        df = df.select(*[F.col(f"`{d}`").cast(schema[d].dataType).alias(d) if d in df.columns else F.lit(None).cast(schema[d].dataType).alias(d) for d in dims], *[c for c in OWN if c in df.columns])
        rows = df.orderBy("rank").collect()  # JSON leaves columns of nulls alone out
        pats = [Pattern(r["wild"], tuple(r[d] for d in dims)) for r in rows]
        col = lambda c: [r[c] for r in rows]
        pins = sorted((r["pin_order"], i, r["pin_value"]) for i, r in enumerate(rows) if "pin_order" in df.columns and r["pin_order"] is not None)
        schema = T.StructType([T.StructField(d, schema[d].dataType) for d in dims])
        return cls(SummarySpec(dims, outcome), pats, col("support"), col("ones"), col("lam"), col("kl"), col("gain"), about["method"], pinned=[(i, v) for _, i, v in pins], schema=schema)

    def to_view(self, spark: SparkSession, name: str) -> None:
        self.to_df(spark).createOrReplaceTempView(name)


def drill(cells: DataFrame, spec: SummarySpec, p: Pattern, along: list[str]) -> DataFrame:
    """Counts below a pattern by a roll-up of further dimensions."""
    return cells.filter(matches(spec, p)).rollup(*along).agg(F.grouping_id().alias("level"), F.sum("n").alias("n"), F.sum("n1").alias("ones"))


def entropy(n, ones):
    """n times the entropy of the rate, in nats."""
    n, ones = np.asarray(n, float), np.asarray(ones, float)
    f = np.clip(ones / np.maximum(n, 1e-300), 1e-15, 1 - 1e-15)
    return np.where(n > 0, -ones * np.log(f) - (n - ones) * np.log1p(-f), 0.0)
