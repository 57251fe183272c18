"""Cross-site boilerplate lines by their spread over distinct sites.

Each line hash gets a HyperLogLog sketch of the sites it occurs on; sketches merge as the
aggregation goes. Only lines whose estimate is near the threshold get an exact distinct
count. Lines on at least ``SITES`` sites are boilerplate and leave every document.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import ROW, batch_of, materialise, own_names_aside, slices, small, with_row

#: Distinct sites that make a line boilerplate, log2 of sketch buckets, and the relative zone counted exactly.
SITES, LG_K, NEAR = 10, 11, 0.25
#: Boilerplate lines up to this many are matched beside the text; beyond it, by a shuffled join.
BESIDE_ROWS = 500_000


def _key(line: str) -> bytes:
    """128 bits, so that different lines don't collide at scale."""
    return xxhash.xxh3_128_digest(line.strip(" ").encode("utf-8", "surrogatepass"))


def _lines(rows: DataFrame) -> DataFrame:
    """``_lr_row, site, pos, key`` of every line that isn't blank."""
    schema = pa.schema([(ROW, pa.int64()), ("site", pa.string()), ("pos", pa.int32()), ("key", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                found = [(r, s, i, _key(x)) for r, s, t in zip(*[part.column(c).to_pylist() for c in (ROW, "site", "text")], strict=True) if t for i, x in enumerate(t.split("\n")) if x.strip(" ")]
                if found:
                    yield batch_of(dict(zip(schema.names, zip(*found, strict=True), strict=True)), schema)

    return rows.select(ROW, F.coalesce("source", F.lit("")).alias("site"), "text").mapInArrow(run, f"{ROW} long, site string, pos int, key binary")


def boilerplate(lines: DataFrame, sites: int = SITES) -> DataFrame:
    """``key``: hashes of the lines found on at least ``sites`` distinct sites, exactly.

    A line needs as many occurrences as sites, so rarer ones never get a sketch. Blank lines
    never get here; repeated rows and ties change nothing, as sites are counted once.
    """
    often = materialise(lines.groupBy("key").agg(F.count("*").alias("n")).filter(F.col("n") >= sites).select("key"), "line-often")
    # Beside a counted, small table the lines needn't move before sketches and sites are aggregated, so a hot line is no hot key.
    spread = materialise(lines.join(small(often, often.count()), "key", "left_semi").groupBy("key").agg(F.hll_sketch_estimate(F.hll_sketch_agg("site", LG_K)).alias("estimate")), "line-spread")
    sure = spread.filter(F.col("estimate") > sites * (1 + NEAR)).select("key")
    near = spread.filter(F.col("estimate").between(sites * (1 - NEAR), sites * (1 + NEAR))).select("key")
    exact = lines.join(small(near, near.count()), "key", "left_semi").select("key", "site").distinct().groupBy("key").agg(F.count("*").alias("n")).filter(F.col("n") >= sites).select("key")
    return sure.unionByName(exact)


@own_names_aside
def remove(docs: DataFrame, sites: int = SITES) -> DataFrame:
    """``docs`` plus ``_n_lines, _n_removed`` with boilerplate lines cut from the text; other lines stay as they are.

    Lines compare without blanks at their ends; empty lines and null texts are never
    removed or counted. A null site counts as one site of its own.
    """
    rows = with_row(docs)
    bad = materialise(boilerplate(_lines(rows), sites), "line-boilerplate")
    if bad.count() <= BESIDE_ROWS:
        keys = docs.sparkSession.sparkContext.broadcast(frozenset(bytes(r[0]) for r in bad.toLocalIterator()))
        marked = rows.withColumn("_lr_gone", F.lit(None).cast("array<int>"))
    else:
        keys = docs.sparkSession.sparkContext.broadcast(frozenset())
        hit = _lines(rows).join(bad, "key", "left_semi").groupBy(ROW).agg(F.collect_set("pos").alias("_lr_gone"))
        marked = rows.join(hit, ROW, "left")

    @F.pandas_udf("text string, n_lines long, n_removed long")
    def cut(text: pd.Series, gone: pd.Series) -> pd.DataFrame:
        out = []
        for t, positions in zip(text, gone, strict=True):
            if t is None:
                out.append((None, 0, 0))
                continue
            lines, listed = t.split("\n"), set(() if positions is None else positions)
            full = [bool(x.strip(" ")) for x in lines]
            kept = [x for i, x in enumerate(lines) if not (full[i] and (i in listed or _key(x) in keys.value))]
            out.append(("\n".join(kept), sum(full), len(lines) - len(kept)))
        return pd.DataFrame(out, columns=["text", "n_lines", "n_removed"])

    marked = marked.withColumn("_lr_cut", cut("text", "_lr_gone"))
    kept = [F.col("_lr_cut.text").alias(c) if c == "text" else F.col(f"`{c}`") for c in docs.columns]
    return marked.select(*kept, F.col("_lr_cut.n_lines").alias("_n_lines"), F.col("_lr_cut.n_removed").alias("_n_removed"))


@own_names_aside
def report(docs: DataFrame) -> DataFrame:
    """One row per document: its lines, the removed ones, and a digest of what is left (null text: empty)."""
    out = remove(docs.select("doc_id", "text", "source"))
    return out.select("doc_id", F.col("_n_lines").alias("n_lines"), F.col("_n_removed").alias("n_removed"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


ORACLE = f"""
WITH l AS (SELECT doc_id, coalesce(source, '') AS site, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
                  generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents),
b AS (SELECT trim(line, ' ') AS k FROM l WHERE trim(line, ' ') <> '' GROUP BY 1 HAVING count(DISTINCT site) >= {SITES}),
m AS (SELECT l.*, b.k IS NOT NULL AS gone FROM l LEFT JOIN b ON trim(l.line, ' ') = b.k)
SELECT doc_id, count(*) FILTER (trim(line, ' ') <> '') AS n_lines, count(*) FILTER (gone) AS n_removed,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS text_sha256
FROM m GROUP BY doc_id
"""
