"""Language identification by the nearest of several centroids per language.

A text becomes a TF-IDF vector of hashed byte trigrams of its lower-case form, normalised
to length one. Each language has several centroids, found by spherical k-means on a
bounded, reproducible sample of labelled texts. The best cosine names the language and is
the score; a text farther from its language than nearly all of that language's sample is
marked as rejected.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import batch_of, materialise, slices, small

DIMS = 4096
CENTROIDS = 4
#: Expected number of sampled labelled texts per language, and the bound over all languages, which lowers it where they are many.
SAMPLE, SAMPLE_TOTAL = 800, 20_000
#: Texts whose cosine is below this quantile of their language's sample are rejected.
REJECT_QUANTILE = 0.005

_LETTER = regex.compile(r"\p{L}")  # the letter categories; number signs such as ½ or Ⅷ are none
_NOISE = re.compile(rb"[\x00-\x1f!-@\[-`{-\x7f]+")


def _codes(text: str) -> np.ndarray:
    """Buckets of the byte trigrams of the lower-case text, with digits and punctuation as blanks."""
    raw = _NOISE.sub(b" ", b" " + text.lower().encode("utf-8", "surrogatepass") + b" ")
    b = np.frombuffer(raw, np.uint8).astype(np.uint32)
    if len(b) < 3:
        return np.empty(0, np.int64)
    gram = (b[:-2] << 16) | (b[1:-1] << 8) | b[2:]
    return ((gram * np.uint32(2654435761)) >> np.uint32(20)).astype(np.int64)


def term_counts(texts: list[str]) -> np.ndarray:
    """Texts by buckets: how often each occurs."""
    out = np.empty((len(texts), DIMS), np.float32)
    for i, t in enumerate(texts):
        out[i] = np.bincount(_codes(t), minlength=DIMS)
    return out


def vectors(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    v = np.log1p(counts) * idf
    return v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)


def spherical_kmeans(v: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Centroids of unit rows, begun far apart and refined by cosine; fewer if there are fewer rows."""
    centre = [v.mean(axis=0)]
    while len(centre) < min(k + 1, len(v) + 1):
        near = (v @ np.array([c / max(np.linalg.norm(c), 1e-12) for c in centre]).T).max(axis=1)
        centre.append(v[int(np.argmin(near))])
    c = np.array(centre[1:]) if len(centre) > 1 else np.array(centre)
    for _ in range(rounds):
        own = (v @ c.T).argmax(axis=1)
        c = np.array([v[own == i].sum(axis=0) if (own == i).any() else c[i] for i in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c


class Model:
    def __init__(self, names: list[str], idf: np.ndarray, centroids: np.ndarray, owner: np.ndarray, floor: np.ndarray):
        self.names, self.idf, self.centroids, self.owner, self.floor = names, idf, centroids, owner, floor

    def predict(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Language number, cosine and whether the distance rule rejects, per text."""
        cosine = vectors(term_counts(texts), self.idf) @ self.centroids.T
        best = cosine.argmax(axis=1)
        score = np.clip(cosine[np.arange(len(texts)), best], 0, 1).astype(float)
        return self.owner[best], score, score < self.floor[self.owner[best]]


def train_on(texts: list[str], langs: list[str], centroids: int = CENTROIDS) -> Model:
    counts = np.concatenate([term_counts(texts[i : i + 256]) for i in range(0, len(texts), 256)])
    idf = np.log((1 + len(texts)) / (1 + (counts > 0).sum(axis=0))).astype(np.float32) + 1
    v = vectors(counts, idf)
    names = sorted(set(langs))
    place = {x: i for i, x in enumerate(names)}
    tag = np.array([place[x] for x in langs])
    found = [spherical_kmeans(v[tag == i], centroids) for i in range(len(names))]
    floor = np.array([np.quantile((v[tag == i] @ c.T).max(axis=1), REJECT_QUANTILE) for i, c in enumerate(found)])
    return Model(names, idf, np.concatenate(found), np.repeat(np.arange(len(names)), [len(c) for c in found]), floor)


def fit(docs: DataFrame, allowed: Column | None = None, sample: int = SAMPLE, total: int = SAMPLE_TOTAL) -> Model | None:
    """Train on a sample of rows with a language, chosen by a hash of the id; None without any.

    Every language is learnt. About ``sample`` texts of each come to the driver, fewer where
    there are so many languages that ``total`` would be passed, and one at least. A language
    with more rows is thinned by a rate that follows from its count.
    """
    usable = docs.select("doc_id", "lang", "text").filter(F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}"))
    usable = usable if allowed is None else usable.filter(allowed)
    usable = usable.withColumn("_u", (F.xxhash64("doc_id") / F.lit(float(1 << 64))) + 0.5)
    sizes = materialise(usable.groupBy("lang").agg(F.count("*").alias("_n"), F.min("_u").alias("_least")), "language-sizes")
    n = sizes.count()
    sample = max(1, min(sample, total // max(1, n)))
    placed = usable.join(small(sizes, n), "lang").withColumn("_place", F.col("_u") * F.col("_n"))
    taken = placed.filter(F.col("_place") < sample).select("text", "lang", "_place", "doc_id").orderBy("_place", "doc_id").limit(total).select("text", "lang")
    rows = [r for r in taken.toLocalIterator() if _LETTER.search(r[0])]
    if len(seen := {r[1] for r in rows}) < n:  # chance left a language without a text: its first one stands in
        first = placed.filter("_u = _least").groupBy("lang").agg(F.min("text").alias("text")).select("text", "lang")
        rows += sorted((r for r in first.toLocalIterator() if r[1] not in seen and _LETTER.search(r[0])), key=lambda r: r[1])
    return train_on([r[0] for r in rows], [r[1] for r in rows]) if rows else None


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """``doc_id, lang_pred, score, rejected`` from the text alone.

    Texts without a letter and null texts are ``und`` with score 0; so are all texts where
    there was nothing to learn from.
    """
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64()), ("rejected", pa.bool_())])
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            for part in slices(batch, "text", 1_000_000):
                texts = part.column("text").to_pylist()
                live = [i for i, t in enumerate(texts) if m is not None and t and _LETTER.search(t)]
                lang, score, rejected = ["und"] * len(texts), [0.0] * len(texts), [True] * len(texts)
                if live:
                    for i, k, s, r in zip(live, *m.predict([texts[i] for i in live]), strict=True):
                        lang[i], score[i], rejected[i] = m.names[k], float(s), bool(r)
                yield batch_of({"doc_id": part.column("doc_id"), "lang_pred": lang, "score": score, "rejected": rejected}, schema)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, lang_pred string, score double, rejected boolean")


def fold(doc_id: str = "doc_id") -> Column:
    """0, 1 or 2; fold 1 is held out. A null id falls into fold 0."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3, F.lit(0))


def report(docs: DataFrame) -> DataFrame:
    """The contract's table: learn from folds 0 and 2, predict every whole text.

    Null texts and texts without a letter are ``und`` with score 0; of equally near
    centroids the first by language name wins. An empty table gives no rows, a table
    without a usable language gives ``und`` everywhere.
    """
    model = fit(docs, fold() != 1)
    out = identify(docs, model)
    return out.select("doc_id", (fold() == 1).alias("held_out"), "lang_pred", "score", "rejected")
