"""Finding all labels contained in a token set.

Every matcher takes ``sets(set_id, toks)`` and ``labels(label_id, entity_id, tier, toks,
size, first_id)`` and returns ``set_id, label_id, entity_id, tier``. All but the two greedy
trie walks return the same rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text
from ..functions.sets import is_subset
from ..storage import stored

#: Labels up to this number may be held as one trie per executor.
TRIE_LABELS = 500_000
#: Sets up to this size are probed by pairs of their tokens.
PAIR_TOKENS = 24
#: Label postings (narrow rows) up to this number may be broadcast.
POSTING_ROWS = 2_000_000
OUT = ("set_id", "label_id", "entity_id", "tier")


def _small(df: DataFrame, broadcast: bool | None) -> DataFrame:
    """``None`` leaves the choice to the optimiser, which knows the size."""
    return F.broadcast(df) if broadcast else df.hint("shuffle_hash") if broadcast is False else df


def scan(sets: DataFrame, labels: DataFrame) -> DataFrame:
    """Every label against every set: the work that the index avoids. A baseline only."""
    left, right = sets.select("set_id", F.col("toks").alias("_t")), labels.select("label_id", "entity_id", "tier", F.col("toks").alias("_l"))
    return left.crossJoin(right).filter(is_subset("_l", "_t")).select(*OUT)


def anchor(sets: DataFrame, labels: DataFrame, broadcast: bool | None = None, anchor_policy: str = "initial", vocab: DataFrame | None = None, tokens: bool = False) -> DataFrame:
    """Index on one token per label: a set only meets the labels anchored at one of its tokens.

    ``initial`` anchors at the smallest id, ``rarest`` at the token with least document
    frequency in ``vocab``. A contained label's anchor is in the set, so none is missed.
    ``tokens`` adds the label's own set as ``_l``.
    """
    keyed = labels.select("label_id", "entity_id", "tier", F.col("toks").alias("_l"), F.col("first_id").alias("_a"))
    if anchor_policy == "rarest":
        words = labels.select("label_id", "tier", F.explode("toks").alias("token_id")).join(vocab.select("token_id", "df"), "token_id")
        rare = words.groupBy("label_id", "tier").agg(F.min_by("token_id", F.struct("df", "token_id")).alias("_a"))
        keyed = keyed.drop("_a").join(rare, ["label_id", "tier"])
    probes = sets.filter(F.size("toks") > 0).select("set_id", "toks", F.explode("toks").alias("_w"))
    inside = (F.size("_l") <= F.size("toks")) & (F.size(F.array_except("_l", "toks")) == 0)
    return probes.join(_small(keyed, broadcast), (F.col("_w") == F.col("_a")) & inside).select(*OUT, *(["_l"] if tokens else []))


def anchor_pairs(sets: DataFrame, labels: DataFrame, broadcast: bool | None = None, tokens: bool = False) -> DataFrame:
    """Index on the two initial tokens of a label, the first two levels of the sorted trie.

    A set of up to ``PAIR_TOKENS`` tokens meets the labels whose initial pair it holds, and
    the labels of one token. A longer set would have too many pairs and meets the labels at
    each of its tokens instead, as with ``anchor``. Sets that are dealt by their id stay
    where they are if the labels are broadcast.
    """
    kind = labels.schema["toks"].dataType.elementType
    one, any_second = F.lit(-1).cast(kind), F.lit(-2).cast(kind)  # no token is a negative number
    second = F.when(F.col("size") > 1, F.col("toks")[1]).otherwise(one)
    keyed = labels.select("label_id", "entity_id", "tier", F.col("toks").alias("_l"), F.col("first_id").alias("_a"), F.explode(F.array(second, any_second)).alias("_b"))
    t = F.col("toks")
    pair = lambda x, y: F.struct(x.alias("a"), y.alias("b"))
    pairs = F.flatten(F.transform(t, lambda x, i: F.transform(F.slice(t, i + 2, F.size(t)), lambda y: pair(x, y))))
    short = F.concat(F.transform(t, lambda x: pair(x, one)), pairs)
    probes = sets.select("set_id", "toks", F.explode_outer(F.when(F.size(t) <= PAIR_TOKENS, short).otherwise(F.transform(t, lambda x: pair(x, any_second)))).alias("_p"))
    inside = (F.size("_l") <= F.size("toks")) & (F.size(F.array_except("_l", "toks")) == 0)
    return probes.join(_small(keyed, broadcast), (F.col("_p.a") == F.col("_a")) & (F.col("_p.b") == F.col("_b")) & inside).select(*OUT, *(["_l"] if tokens else []))


def label_ranges(labels: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Labels in sorted order with positions, and per initial token its range ``lo <= pos < hi``."""
    from .ranking import number_rows

    placed = number_rows(labels, ["tier", "toks", "label_id"], "pos", start=0)
    index = placed.groupBy("first_id").agg(F.min("pos").alias("lo"), (F.max("pos") + 1).alias("hi"))
    return placed, index


def anchor_ranges(sets: DataFrame, labels: DataFrame) -> DataFrame:
    """The same index as intervals over the sorted labels: token to range, range to positions, position to label."""
    placed, _ = label_ranges(labels)
    index = placed.groupBy("tier", "first_id").agg(F.min("pos").alias("lo"), (F.max("pos") + 1).alias("hi"))
    probes = sets.filter(F.size("toks") > 0).select("set_id", "toks", F.explode("toks").alias("_w")).join(index, F.col("_w") == F.col("first_id"))
    at = probes.select("set_id", "toks", F.explode(F.sequence("lo", F.col("hi") - 1)).alias("pos"))
    rows = placed.select("pos", "label_id", "entity_id", "tier", F.col("toks").alias("_l"))
    return at.join(rows, "pos").filter(is_subset("_l", "toks")).select(*OUT)


def pair_postings(labels: DataFrame) -> DataFrame:
    """``label_id, entity_id, tier, _a, _b, _need``: a label under its initial token beside each other one, and under each token alone.

    ``_need`` is the number of postings of the kind that a label has: pairs with its initial
    token (``_b`` -1 where it has no other), or tokens (``_b`` -2).
    """
    kind = labels.schema["toks"].dataType.elementType
    none, alone = F.lit(-1).cast(kind), F.lit(-2).cast(kind)  # no token is a negative number
    post = lambda x, y, n: F.struct(x.alias("a"), y.alias("b"), n.cast("long").alias("n"))
    others = F.when(F.col("size") > 1, F.slice("toks", 2, F.col("size"))).otherwise(F.array(none))
    paired = F.transform(others, lambda y: post(F.col("toks")[0], y, F.size(others)))
    single = F.transform("toks", lambda x: post(x, alone, F.col("size")))
    rows = labels.filter("size > 0").select("label_id", "entity_id", "tier", F.explode(F.concat(paired, single)).alias("_p"))
    return rows.select("label_id", "entity_id", "tier", F.col("_p.a").alias("_a"), F.col("_p.b").alias("_b"), F.col("_p.n").alias("_need"))


def hits(sets: DataFrame, labels: DataFrame, limit: int = POSTING_ROWS, salts: int = 16) -> DataFrame:
    """One row per posting of a label that a set holds: ``set_id, label_id, entity_id, tier, _need``.

    Up to ``limit`` postings are broadcast beside sets that are dealt by their id; more are
    joined by their key, frequent ones over ``salts`` tasks each.
    """
    kind = sets.schema["toks"].dataType.elementType
    t, none, alone = F.col("toks"), F.lit(-1).cast(kind), F.lit(-2).cast(kind)
    pair = lambda x, y: F.struct(x.alias("a"), y.alias("b"))
    pairs = F.flatten(F.transform(t, lambda x, i: F.transform(F.slice(t, i + 2, F.size(t)), lambda y: pair(x, y))))
    short = F.concat(F.transform(t, lambda x: pair(x, none)), pairs)
    probe = F.explode(F.when(F.size(t) <= PAIR_TOKENS, short).otherwise(F.transform(t, lambda x: pair(x, alone)))).alias("_p")
    right = pair_postings(labels)
    keyed = lambda d, *more: d.select("set_id", probe).select("set_id", F.col("_p.a").alias("_a"), F.col("_p.b").alias("_b"), *more)
    if labels.agg(F.coalesce(F.sum(2 * F.col("size")), F.lit(0))).first()[0] <= limit:
        found = keyed(sets.repartition("set_id")).join(F.broadcast(right), ["_a", "_b"])
    else:
        left = keyed(sets, F.pmod(F.xxhash64("set_id"), F.lit(salts)).alias("_salt"))
        found = left.join(right.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long")))), ["_a", "_b", "_salt"])
    return found.select("set_id", "label_id", "entity_id", "tier", "_need")


def counting(sets: DataFrame, labels: DataFrame, limit: int = POSTING_ROWS, salts: int = 16) -> DataFrame:
    """Hits per set and label through the postings; a label matches when all its postings hit.

    Postings are pairs of a label's initial token with each of its others, so a token that
    most labels share gives hits only beside an initial token of the set. Sets of more than
    ``PAIR_TOKENS`` tokens would hold too many pairs and count single tokens.
    """
    counted = hits(sets, labels, limit, salts).groupBy("set_id", "label_id", "entity_id", "tier").agg(F.count("*").alias("_n"), F.first("_need").alias("_s"))
    return counted.filter("_n = _s").select(*OUT)


def in_texts(texts: DataFrame, labels: DataFrame, limit: int = POSTING_ROWS) -> DataFrame:
    """``record_id, label_key`` of the labels contained in long texts, from ``record_id, title`` and ``label_id, label_key, tokens``.

    A text meets the labels whose rarest token (among the labels) it holds, in its own row:
    with up to ``limit`` label tokens the labels are broadcast and no text is shuffled. With
    more, the texts' token sets are written once and only row numbers and single tokens
    are shuffled. A label's anchor is one token, so each row meets it once.
    """
    words = labels.select("label_id", F.explode("tokens").alias("token"))
    freq = words.groupBy("token").agg(F.count("*").alias("df"))
    rare = words.join(freq, "token").groupBy("label_id").agg(F.min_by("token", F.struct("df", "token")).alias("_w"))
    keyed = labels.select("label_id", "label_key", F.col("tokens").alias("_l")).join(rare, "label_id")
    sets = texts.select("record_id", text.token_set("title").alias("_t"))
    inside = (F.size("_l") <= F.size("_t")) & (F.size(F.array_except("_l", "_t")) == 0)
    if labels.agg(F.coalesce(F.sum(F.size("tokens")), F.lit(0))).first()[0] <= limit:
        near = sets.select("record_id", "_t", F.explode("_t").alias("_w")).join(F.broadcast(keyed), "_w")
        return near.filter(inside).select("record_id", "label_key")
    sets = stored(sets.withColumn("_row", F.monotonically_increasing_id()), "text-tokens")
    near = sets.select("_row", F.explode("_t").alias("_w")).join(keyed.select("_w", "label_id"), "_w").select("_row", "label_id")
    return near.join(sets, "_row").join(keyed.drop("_w"), "label_id").filter(inside).select("record_id", "label_key")


# --- trie ------------------------------------------------------------------------
def build_trie(rows) -> dict:
    """Nested dicts by token; the key ``None`` lists the labels that end at a node."""
    root: dict = {}
    for label_id, entity_id, tier, toks in rows:
        node = root
        for t in toks:
            node = node.setdefault(t, {})
        if toks:
            node.setdefault(None, []).append((label_id, entity_id, tier))
    return root


def walk(root: dict, toks: list, mode: str = "complete") -> list[tuple]:
    """Labels met in a trie by one title.

    ``complete`` tries every later token that has a successor at every node reached;
    ``greedy`` goes down whenever it can and never comes back; ``greedy_restart`` does so
    from each token of the title.
    """
    found = []
    if mode == "complete":
        stack = [(root, 0)]
        while stack:
            node, i = stack.pop()
            found += node.get(None, ())
            if len(node) > (None in node):
                stack += [(node[t], j + 1) for j, t in enumerate(toks[i:], i) if t in node]
        return found
    for start in range(len(toks) if mode == "greedy_restart" else min(1, len(toks))):
        node = root
        for t in toks[start:]:
            if t in node:
                node = node[t]
                found += node.get(None, ())
            elif mode == "greedy_restart" and node is root:
                break
    return list(dict.fromkeys(found))


def trie(sets: DataFrame, labels: DataFrame, mode: str = "complete", limit: int = TRIE_LABELS) -> DataFrame:
    """A trie broadcast once per executor and walked batch by batch.

    Above ``limit`` labels the complete walk goes level by level as joins instead.
    """
    n = labels.count()
    if n > limit:
        if mode != "complete":
            raise ValueError(f"{n} labels exceed {limit}; only the complete walk has a distributed form")
        return trie_levels(sets, labels)
    rows = [tuple(r) for r in labels.select("label_id", "entity_id", "tier", "toks").toLocalIterator()]
    shared = sets.sparkSession.sparkContext.broadcast(build_trie(rows))
    id_type = dict(sets.dtypes)["set_id"]

    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        root = shared.value
        for b in batches:
            hits = [(s, *m) for s, t in zip(b.column("set_id").to_pylist(), b.column("toks").to_pylist(), strict=True) for m in walk(root, t or [], mode)]
            if hits:
                cols = list(zip(*hits, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(cols[0], b.schema.field("set_id").type), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int32())], names=list(OUT))

    return sets.select("set_id", "toks").mapInArrow(probe, f"set_id {id_type}, label_id long, entity_id long, tier int")


def trie_edges(labels: DataFrame) -> DataFrame:
    """``parent, token, node, depth, ends``: a node is named by its path; ``ends`` are the labels, by id and tier, that end there."""
    steps = labels.select("label_id", "tier", "toks", F.explode(F.sequence(F.lit(1), F.size("toks"))).alias("depth"))
    path = F.concat_ws(",", F.slice("toks", 1, F.col("depth")).cast("array<string>"))
    above = F.concat_ws(",", F.slice("toks", 1, F.col("depth") - 1).cast("array<string>"))
    ends = F.when(F.col("depth") == F.size("toks"), F.struct("label_id", "tier"))
    return steps.select(above.alias("parent"), F.element_at("toks", F.col("depth")).alias("token"), path.alias("node"), "depth", ends.alias("_end")).groupBy("parent", "token", "node", "depth").agg(F.collect_set("_end").alias("ends"))


def trie_levels(sets: DataFrame, labels: DataFrame, max_depth: int | None = None) -> DataFrame:
    """The complete walk as one join per level over the live frontier."""
    depth = max_depth or labels.agg(F.coalesce(F.max("size"), F.lit(0))).first()[0]
    edges = stored(trie_edges(labels), "trie-edges")
    frontier = sets.select("set_id", "toks", F.lit("").alias("node"), F.lit(None).cast("int").alias("_last"))
    found = None
    for level in range(1, depth + 1):
        later = F.col("toks") if level == 1 else F.filter("toks", lambda t: t > F.col("_last"))
        steps = frontier.select("set_id", "toks", F.col("node").alias("parent"), F.explode(later).alias("token"))
        reached = steps.join(edges.filter(F.col("depth") == level).drop("depth"), ["parent", "token"])
        ended = reached.filter(F.size("ends") > 0).select("set_id", F.explode("ends").alias("_e")).select("set_id", "_e.label_id", "_e.tier")
        found = ended if found is None else found.unionByName(ended)
        frontier = reached.select("set_id", "toks", "node", F.col("token").alias("_last"))
    owner = labels.select("label_id", "entity_id", "tier")
    if found is None:
        found = sets.select("set_id", F.lit(0).cast("long").alias("label_id"), F.lit(0).alias("tier")).limit(0)
    return found.join(owner, ["label_id", "tier"]).select(*OUT)


def candidates(sets: DataFrame, labels: DataFrame) -> DataFrame:
    """One row: (set, label) tests that the index leaves, against those of a full scan."""
    per_token = labels.groupBy("first_id").agg(F.count("*").alias("_n"))
    tested = sets.select(F.explode("toks").alias("first_id")).groupBy("first_id").agg(F.count("*").alias("_s")).join(per_token, "first_id").agg(F.coalesce(F.sum(F.col("_s") * F.col("_n")), F.lit(0)).cast("long").alias("candidates"))
    all_pairs = sets.agg(F.count("*").alias("_a")).join(labels.agg(F.count("*").alias("_b"))).select((F.col("_a") * F.col("_b")).alias("scan_tests"))
    return tested.join(all_pairs)


#: Matchers that can hand on the label sets they compared.
WITH_TOKENS = ("anchor", "anchor_pairs")
MATCHERS = {"scan": scan, "anchor": anchor, "anchor_pairs": anchor_pairs, "anchor_ranges": anchor_ranges, "counting": counting, "trie": trie, "trie_levels": trie_levels}
