"""Quality rules whose thresholds are certified on labelled rows.

A rule rejects a document if one of its signals exceeds a cutoff. Labelled documents are
split by a hash of their id. One part, per stratum (language), orders the cutoffs of all
signals into a path of rules that reject more and more, the surest rejections first. The
other part, the holdout, tests the rules of the path one after the other: a rule is
certified if the exact binomial upper bound of its false rejections stays below the limit,
and the first rule that fails ends the path. Tests in a fixed order need no correction along
the path, so the error probability is only divided by the number of strata. A stratum whose
holdout is too small to certify any rule takes the rules of all strata together.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import batch_of, discard, give_back, materialise, own_names_aside, slices, small

SYMBOLS = "#*$%&|<>"
#: Share of good documents that all rules of a stratum together may reject, and the error probability of that claim for all strata.
ALPHA, DELTA = 0.03, 0.05
#: Every step of a path must reject this share of bad documents among the labelled ones that it adds.
LEAST_BAD = 0.8
#: Tenths of the labelled documents that choose the path; the others test it.
CHOOSING = 4
#: Signals with their grids of cutoffs; rates are per word or per line.
GRIDS = {
    "symbol_rate": [0.02 * 1.35**i for i in range(16)],
    "bang_rate": [0.02 * 1.35**i for i in range(16)],
    "upper_rate": [0.1 + 0.05 * i for i in range(16)],
    "repeat_rate": [0.02 * 1.3**i for i in range(16)],
    "dup_line_rate": [0.02 * 1.3**i for i in range(16)],
}
#: What the contract rejects whatever the labels say.
BASE = "n_words < 50 OR 100 * n_repeat_words > 50 * n_words"

_FIELDS = [("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), *[(s, pa.float64()) for s in GRIDS]]


def repeated_words(words: list[bytes]) -> int:
    """Words that lie in a window of three words found at least twice."""
    n = len(words)
    if n < 4:
        return 0
    if len(set(zip(words, words[1:], words[2:]))) == n - 2:
        return 0
    table: dict[bytes, int] = {}
    ids = np.array([table.setdefault(w, len(table)) for w in words], np.int64)
    pair = np.unique(ids[:-1] * len(table) + ids[1:], return_inverse=True)[1]
    _, window, count = np.unique(pair[:-1] * np.int64(len(table)) + ids[2:], return_inverse=True, return_counts=True)
    again = np.flatnonzero(count[window] > 1)
    covered = np.zeros(n, bool)
    for k in range(3):
        covered[again + k] = True
    return int(covered.sum())


def measure(text: str | None) -> tuple:
    """The counts and signals of one text; null and empty texts have none."""
    text = text or ""
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()  # splits bytes at exactly the ASCII white space
    n = len(words)
    spaces = sum(map(text.count, " \t\n\v\f\r"))
    symbols = sum(map(text.count, SYMBOLS))
    lines = [x for x in text.split("\n") if x.encode("utf-8", "surrogatepass").strip()]
    dup = len(lines) - len(set(lines))
    repeat = repeated_words(words)
    per = max(n, 1)
    letters = len(text) - spaces - symbols
    upper = sum(map(raw.count, _CAPITALS))
    return n, len(text) - spaces, symbols, dup, repeat, symbols / per, text.count("!") / per, upper / max(letters, 1), repeat / per, dup / max(len(lines), 1)


_CAPITALS = [bytes([b]) for b in range(65, 91)]


def signals(docs: DataFrame, id_col: str = "doc_id", text: str = "text", stratum: str = "lang") -> DataFrame:
    """``doc_id, stratum`` (null: empty string) and the counts and signals of every whole text."""
    schema = pa.schema([("doc_id", pa.int64()), ("stratum", pa.string()), *_FIELDS])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                rows = [measure(t) for t in part.column("text").to_pylist()]
                cols = dict(zip([f[0] for f in _FIELDS], zip(*rows, strict=True), strict=True))
                yield batch_of({"doc_id": part.column("doc_id"), "stratum": part.column("stratum"), **cols}, schema)
        give_back()

    ddl = "doc_id long, stratum string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, " + ", ".join(f"{s} double" for s in GRIDS)
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text).alias("text"), F.coalesce(F.col(stratum), F.lit("")).alias("stratum")).mapInArrow(run, ddl)


def _beta_tail(a: float, b: float, x: float) -> float:
    """Regularised incomplete beta function by its continued fraction."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    if x > (a + 1) / (a + b + 2):
        return 1 - _beta_tail(b, a, 1 - x)
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) / a
    c, d = 1.0, 1 / max(1 - (a + b) * x / (a + 1), 1e-300)
    total = d
    for m in range(1, 10_000):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + num * d
            d = 1 / (d if abs(d) > 1e-300 else 1e-300)
            c = 1 + num / c
            c = c if abs(c) > 1e-300 else 1e-300
            total *= c * d
        if abs(c * d - 1) < 1e-13:
            break
    return min(1.0, front * total)


def upper_bound(k: int, n: int, delta: float) -> float:
    """Exact (Clopper-Pearson) upper bound of a rate seen ``k`` times in ``n``; 1 without trials."""
    if n == 0 or k >= n:
        return 1.0
    lo, hi = k / n, 1.0
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if 1 - _beta_tail(k + 1, n - k, mid) > delta else (lo, mid)
    return hi


def path_of(bins: dict[str, list[tuple[int, int]]], least_bad: float = LEAST_BAD) -> list[tuple[str, int]]:
    """Steps ``(signal, level)``: from each step on, documents at that level of the signal or above are rejected.

    ``bins`` has (good, bad) per signal and level, level 0 being below all cutoffs. Each step
    lowers one signal to where the labelled documents that it adds have the largest bad share
    (one half of each kind is added to the counts); ties take more documents, then the first
    signal. It ends where no step reaches ``least_bad``.
    """
    at = {s: len(b) for s, b in bins.items()}
    steps = []
    while True:
        best = None
        for order, s in enumerate(bins):
            good = bad = 0
            for level in range(at[s] - 1, 0, -1):
                good, bad = good + bins[s][level][0], bad + bins[s][level][1]
                rate = (bad + 0.5) / (good + bad + 1)
                if good + bad and rate >= least_bad and (best is None or (rate, good + bad, -order) > best[0]):
                    best = ((rate, good + bad, -order), s, level)
        if best is None:
            return steps
        steps.append(best[1:])
        at[best[1]] = best[2]


def certified(false: list[int], n_good: int, alpha: float, delta: float) -> int:
    """How many first steps pass: ``false`` holds the good holdout documents that each step newly rejects."""
    k = 0
    for i, more in enumerate(false):
        k += more
        if upper_bound(k, n_good, delta) > alpha:
            return i
    return len(false)


def fit(measured: DataFrame, labels: DataFrame, alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """Certified cutoffs: ``stratum, signal, cutoff``; a null stratum stands for strata without labels.

    All labelled rows that pass the base rule count (a document labelled twice counts by its
    lowest quality; null labels and ids are left out). What is gathered per stratum are
    histograms over levels and steps, never rows.
    """
    names = list(GRIDS)
    truth = labels.filter("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("_good"))
    # A document exceeds the first `level` cutoffs of its signal's ascending grid.
    levels = [F.expr(f"size(filter(array({','.join(map(repr, g))}), c -> {s} > c))").cast("int").alias(s) for s, g in GRIDS.items()]
    choosing = (F.pmod(F.xxhash64("doc_id"), F.lit(10)) < CHOOSING).alias("choosing")
    known = measured.filter(f"NOT ({BASE})").join(truth, "doc_id").select("stratum", (F.col("_good") > 0).alias("good"), choosing, *levels)
    # Labelled rows are counted by their levels, so what follows works on cells; each cell also counts for all strata together.
    cells = known.groupBy("stratum", "good", "choosing", *names).agg(F.count("*").alias("n"))
    cells = materialise(cells.withColumn("stratum", F.explode(F.array(F.col("stratum"), F.lit(None).cast("string")))), "quality-cells")

    stacked = ", ".join(f"'{s}', {s}" for s in names)
    bins = cells.filter("choosing").selectExpr("stratum", "good", "n", f"stack({len(names)}, {stacked}) as (signal, level)").groupBy("stratum", "signal", "level", "good").agg(F.sum("n").alias("n"))

    def paths(found: pd.DataFrame) -> pd.DataFrame:
        table = {s: [[0, 0] for _ in range(len(GRIDS[s]) + 1)] for s in names}
        for s, level, good, n in zip(found["signal"], found["level"], found["good"], found["n"], strict=True):
            table[s][level][0 if good else 1] += int(n)
        steps = path_of({s: [tuple(x) for x in b] for s, b in table.items()})
        first = [[next((i for i, (t, at) in enumerate(steps) if t == s and level >= at), len(steps)) for level in range(len(GRIDS[s]) + 1)] for s in names]
        return pd.DataFrame({"stratum": [found["stratum"].iloc[0]], "steps": [[{"signal": s, "level": at} for s, at in steps]], "first": [first]})

    path = materialise(bins.groupBy("stratum").applyInPandas(paths, "stratum string, steps array<struct<signal: string, level: int>>, first array<array<int>>"), "quality-paths")
    same = F.expr("a.stratum <=> b.stratum")
    step = F.least(*[F.expr(f"b.first[{i}][a.{s}]") for i, s in enumerate(names)])
    tested = cells.filter("NOT choosing AND good").alias("a").join(small(path, path.count(), 10_000).alias("b"), same).select("a.stratum", "b.steps", step.alias("step"), "a.n")
    strata = max(1, path.count())

    def test(found: pd.DataFrame) -> pd.DataFrame:
        steps = found["steps"].iloc[0]
        false, n_good = [0] * len(steps), int(found["n"].sum())
        for i, n in zip(found["step"], found["n"], strict=True):
            if i < len(steps):
                false[i] += int(n)
        passed = certified(false, n_good, alpha, delta / strata)
        out = {s: GRIDS[s][min(x["level"] for x in steps[:passed] if x["signal"] == s) - 1] for s in names if any(x["signal"] == s for x in steps[:passed])}
        able = upper_bound(0, n_good, delta / strata) <= alpha
        return pd.DataFrame({"stratum": [found["stratum"].iloc[0]] * len(names), "signal": names, "cutoff": [out.get(s) for s in names], "able": [able] * len(names)})

    tested = tested.groupBy("stratum", "steps", "step").agg(F.sum("n").alias("n"))
    own = materialise(tested.groupBy("stratum").applyInPandas(test, "stratum string, signal string, cutoff double, able boolean"), "quality-tested")
    pooled = own.filter("stratum IS NULL").select(F.col("signal").alias("_s"), F.when(F.col("able"), F.col("cutoff")).alias("_all"))
    # Strata that have labelled rows but can't be certified on their own take the pooled rules, and so do strata without any.
    every = cells.select("stratum").distinct().crossJoin(F.broadcast(pooled)).alias("e")
    chosen = every.join(own.alias("o"), F.expr("e.stratum <=> o.stratum AND e._s = o.signal"), "left")
    return chosen.select("e.stratum", F.col("e._s").alias("signal"), F.when(F.col("o.able"), F.col("o.cutoff")).otherwise(F.col("e._all")).alias("cutoff"))


def _wide(cutoffs: DataFrame) -> tuple[DataFrame, dict[str, float | None]]:
    """One row per labelled stratum with a cutoff per signal, and the cutoffs of all others."""
    wide = materialise(cutoffs.groupBy("stratum").pivot("signal", list(GRIDS)).agg(F.first("cutoff")).select(F.col("stratum").alias("_lr_stratum"), F.lit(True).alias("_lr_known"), *[F.col(s).alias(f"_lr_cut_{s}") for s in GRIDS]), "quality-cutoffs")
    rest = wide.filter("_lr_stratum IS NULL").first()
    return wide.filter("_lr_stratum IS NOT NULL"), {s: rest[f"_lr_cut_{s}"] if rest else None for s in GRIDS}


def _with_cutoffs(rows: DataFrame, stratum: Column, cutoffs: DataFrame) -> DataFrame:
    """``rows`` with ``_lr_cut_<signal>``, null where nothing is cut."""
    wide, rest = _wide(cutoffs)
    joined = rows.withColumn("_lr_stratum", F.coalesce(stratum, F.lit(""))).join(small(wide, wide.count(), 10_000), "_lr_stratum", "left")
    return joined.withColumns({f"_lr_cut_{s}": F.when(F.col("_lr_known"), F.col(f"_lr_cut_{s}")).otherwise(F.lit(rest[s]).cast("double")) for s in GRIDS})


def judge(measured: DataFrame, cutoffs: DataFrame) -> DataFrame:
    """``measured`` with ``base_failed`` and ``kept``; a signal without a certified cutoff rejects nothing."""
    over = F.lit(False)
    for s in GRIDS:
        over = over | F.coalesce(F.col(s) > F.col(f"_lr_cut_{s}"), F.lit(False))
    judged = _with_cutoffs(measured, F.col("stratum"), cutoffs).withColumn("base_failed", F.expr(BASE))
    return judged.withColumn("kept", ~F.col("base_failed") & ~over)


@own_names_aside
def report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The contract's table over every row. An empty table gives no rows."""
    measured = materialise(signals(docs), "quality-signals")
    return judge(measured, fit(measured, labels)).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


@own_names_aside
def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``docs`` without the documents that a rule rejects; same columns.

    The text is measured where it is read, so it isn't shuffled: signals are computed a
    second time beside the row instead of being joined to it. Null and empty texts fail the
    base rule; equal rows are judged alike; a null language is a stratum of its own.
    """
    measured = materialise(signals(docs), "quality-signals")
    cut = materialise(fit(measured, labels), "quality-fit")
    discard(measured)
    joined = _with_cutoffs(docs, F.col("lang"), cut)
    names = docs.columns
    at = {f[0]: i for i, f in enumerate(_FIELDS)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                cuts = list(zip(*[part.column(f"_lr_cut_{s}").to_pylist() for s in GRIDS], strict=True))
                keep = []
                for t, limits in zip(part.column("text").to_pylist(), cuts, strict=True):
                    m = measure(t)
                    base = m[0] < 50 or 100 * m[4] > 50 * m[0]
                    keep.append(not base and not any(c is not None and m[at[s]] > c for s, c in zip(GRIDS, limits, strict=True)))
                yield part.select(names).filter(pa.array(keep, pa.bool_()))
        give_back()

    return joined.select(*[F.col(f"`{c}`") for c in [*names, *(f"_lr_cut_{s}" for s in GRIDS)]]).mapInArrow(run, docs.schema)
