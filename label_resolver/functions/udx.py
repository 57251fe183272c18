"""User-defined forms: a vectorised trie probe, a table function, set aggregates and an estimator."""

from __future__ import annotations

import pandas as pd
from pyspark.ml import Estimator, Model
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import matchers


def trie_probe(spark: SparkSession, labels: DataFrame, limit: int = matchers.TRIE_LABELS):
    """A function of one token array that gives the ids of the labels inside it; the trie is broadcast, its size checked."""
    if (n := labels.count()) > limit:
        raise ValueError(f"{n} labels exceed {limit}")
    shared = spark.sparkContext.broadcast(matchers.build_trie([tuple(r) for r in labels.select("label_id", "entity_id", "tier", "toks").toLocalIterator()]))

    @F.pandas_udf("array<bigint>")
    def probe(toks: pd.Series) -> pd.Series:
        root = shared.value
        return toks.map(lambda t: sorted(m[0] for m in matchers.walk(root, [] if t is None else list(t))))

    return probe


def register_match_labels(spark: SparkSession, labels: DataFrame, name: str = "match_labels", limit: int = matchers.TRIE_LABELS) -> None:
    """A table function ``match_labels(toks)`` for SQL: rows ``label_id, entity_id, tier``."""
    if (n := labels.count()) > limit:
        raise ValueError(f"{n} labels exceed {limit}")
    rows = [tuple(r[:3]) + (list(r[3]),) for r in labels.select("label_id", "entity_id", "tier", "toks").toLocalIterator()]

    @F.udtf(returnType="label_id bigint, entity_id bigint, tier int")
    class MatchLabels:
        def __init__(self):
            self.root = matchers.build_trie(rows)

        def eval(self, toks):
            yield from matchers.walk(self.root, list(toks or ()))

    spark.udtf.register(name, MatchLabels)


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def set_union_agg(toks: pd.Series) -> list:
    """Union of the token sets of a group."""
    return sorted({int(t) for s in toks for t in s})


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def set_intersect_agg(toks: pd.Series) -> list:
    """Tokens that all sets of a group share: a candidate label."""
    common = None
    for s in toks:
        common = {int(t) for t in s} if common is None else common & {int(t) for t in s}
    return sorted(common or ())


def common_core(df: DataFrame, by: str, toks: str = "toks") -> DataFrame:
    """The same intersection without a list per group: tokens that occur as often as the group has rows."""
    n = df.groupBy(by).agg(F.count("*").alias("_n"))
    seen = df.select(by, F.explode(toks).alias("_t")).groupBy(by, "_t").agg(F.count("*").alias("_k"))
    full = seen.join(n, by).filter("_k = _n").groupBy(by).agg(F.array_sort(F.collect_list("_t")).alias("core"))
    return n.select(by).join(full, by, "left").select(by, F.coalesce("core", F.array().cast("array<int>")).alias("core"))


def row_local_match(labels: DataFrame, toks: Column | str, limit: int = 1_000) -> Column:
    """Containment against few labels as one expression, for plans that allow no join."""
    rows = [tuple(r) for r in labels.select("label_id", "entity_id", "toks").limit(limit + 1).toLocalIterator()]
    if len(rows) > limit:
        raise ValueError(f"more than {limit} labels")
    c = F.col(toks) if isinstance(toks, str) else toks
    made = F.array(*[F.struct(F.lit(i).cast("long").alias("label_id"), F.lit(e).cast("long").alias("entity_id"), F.array(*map(F.lit, t)).alias("l")) for i, e, t in rows])
    return F.filter(made, lambda x: F.size(F.array_except(x["l"], c)) == 0)


class LabelResolver(Estimator):
    """``fit`` learns the dictionary and both label tiers from label rows; the model resolves records with titles."""

    def __init__(self, non_critical: tuple[str, ...] = (), matcher: str = "anchor_pairs", fallback_on: str = "no_match"):
        super().__init__()
        self.non_critical, self.matcher, self.fallback_on = tuple(non_critical), matcher, fallback_on

    def _fit(self, dataset: DataFrame) -> LabelResolverModel:
        from ..plans import resolve

        return LabelResolverModel(resolve.prepare(dataset, self.non_critical), self.matcher, self.fallback_on)


class LabelResolverModel(Model):
    def __init__(self, prepared, matcher: str, fallback_on: str):
        super().__init__()
        self.prepared, self.matcher, self.fallback_on = prepared, matcher, fallback_on

    def _transform(self, dataset: DataFrame) -> DataFrame:
        from ..plans import resolve

        return resolve.resolve_titles(dataset, self.prepared.vocab, self.prepared.encoded, self.prepared.reduced, matcher=self.matcher, fallback_on=self.fallback_on)
