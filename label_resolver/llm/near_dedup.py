"""Near duplicates on shingles of five words by ProbMinHash, banding and verification.

A document is a weighted set of shingles. Each shingle sends arrivals of a Poisson process
with its weight as the rate; an arrival falls into a random register, every register keeps
its earliest shingle, and a shingle stops as soon as its next arrival is later than all
registers. Two documents agree in a register with the probability Jaccard of their sets.
Documents that share a band of registers become candidates, and exact Jaccard similarity of
the shingle sets decides. Classes are the connected components of the links.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import ROW, batch_of, discard, give_back, materialise, own_names_aside, slices, small, with_row

SHINGLE, SIMILARITY = 5, 0.8
#: 24 bands of 6 registers with equal weights: a pair at 0.8 shares a band with probability 0.9993.
BANDS, PER_BAND = 24, 6
#: Candidate components with more shingles than this are verified in blocks instead of one task.
TASK_SHINGLES = 200_000
#: Shingles of one component that meet its hub in one task.
HUB_SHINGLES = 50_000
#: Edges (two numbers each) up to this number are closed in one task.
LOCAL_EDGES = 1_000_000

_U = np.uint64
_ODD = _U(0x9E3779B97F4A7C15)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_PIECE = 1 << 20


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser with good avalanche."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTE = _mix(np.arange(1, 257, dtype=np.uint64) * _ODD)
_BASE = 0xD1342543DE82EF95


def _powers(base: int, n: int) -> np.ndarray:
    return np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(n - 1, base, np.uint64)]))


_POWER: dict[str, np.ndarray] = {}


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWER.get("up", ())) < n:
        _POWER["up"], _POWER["down"] = _powers(_BASE, n), _powers(pow(_BASE, -1, 1 << 64), n)
    return _POWER["up"], _POWER["down"]


def word_hashes(raw: bytes) -> np.ndarray:
    """A 64-bit hash of every word of a text, words being runs without ASCII white space."""
    found, at = [], 0
    while at < len(raw):
        end = at + _PIECE
        while end < len(raw) and not _SPACE[raw[end]]:  # pieces end between words
            end += 1
        b = np.frombuffer(raw, np.uint8, min(end, len(raw)) - at, at)
        at = end
        word = np.concatenate([[False], ~_SPACE[b], [False]])
        edge = np.flatnonzero(word[1:] != word[:-1])
        start, stop = edge[::2], edge[1::2]
        up, down = _tables(len(b))
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTE[b] * up[: len(b)], dtype=np.uint64)])
        found.append(_mix((total[stop] - total[start]) * down[start] + (stop - start).astype(np.uint64) * _ODD))
    return np.concatenate(found) if found else np.empty(0, np.uint64)


def shingles_of(words: np.ndarray) -> np.ndarray:
    """Hashes of all runs of five words; a shorter text is one shingle, an empty one has none."""
    n = len(words)
    if n < SHINGLE:
        width, out = n, np.zeros(min(n, 1), np.uint64)
    else:
        width, out = SHINGLE, np.zeros(n - SHINGLE + 1, np.uint64)
    for k in range(width):
        out = _mix(out * _ODD + words[k : k + len(out)])
    return out


def sketch(sets: list[tuple[np.ndarray, np.ndarray]], registers: int) -> np.ndarray:
    """Registers (documents by ``registers``) of non-empty weighted sets, all documents at once."""
    count = len(sets)
    owner = np.repeat(np.arange(count), [len(s) for s, _ in sets])
    item = np.concatenate([s for s, _ in sets])
    rate = np.concatenate([w for _, w in sets])
    first = np.full(count * registers, np.inf)
    held = np.zeros(count * registers, np.uint64)
    limit = np.full(count, np.inf)
    time, turn = np.zeros(len(item)), 0
    while len(item):
        turn += 1
        draw = _mix(item + _U(turn * int(_ODD) & 0xFFFFFFFFFFFFFFFF))
        time = time - np.log1p(-((draw >> _U(11)) * 2.0**-53)) / rate
        live = time < limit[owner]
        if not live.all():
            owner, item, rate, time, draw = owner[live], item[live], rate[live], time[live], draw[live]
            if not len(item):
                break
        slot = owner * registers + (_mix(draw + _ODD) % _U(registers)).astype(np.int64)
        np.minimum.at(first, slot, time)
        won = first[slot] == time
        held[slot[won]] = item[won]
        docs = np.flatnonzero(np.bincount(owner, minlength=count)) if turn > 1 else np.arange(count)
        limit[docs] = first.reshape(count, registers)[docs].max(axis=1)
    return held.reshape(count, registers)


def bands_of(registers: np.ndarray) -> np.ndarray:
    """One key per band; the band's number is part of it."""
    keys = np.tile(np.arange(1, BANDS + 1, dtype=np.uint64), (len(registers), 1))
    parts = registers.reshape(len(registers), BANDS, PER_BAND)
    for k in range(PER_BAND):
        keys = _mix(keys * _ODD + parts[:, :, k])
    return keys.view(np.int64)


def band_keys(sets: list[tuple[np.ndarray, np.ndarray]]) -> list[np.ndarray]:
    """Distinct band keys of non-empty counted sets: with equal weights, and with weights that grow with the counts.

    The links to be found are those of plain sets, which equal weights reach however often
    a shingle is repeated. Without repeats both sketches are the same.
    """
    keys = list(bands_of(sketch([(s, np.ones(len(s))) for s, _ in sets], BANDS * PER_BAND)))
    repeats = [i for i, (_, n) in enumerate(sets) if n.max() > 1]
    if repeats:
        weighted = bands_of(sketch([(sets[i][0], 1 + np.log(sets[i][1])) for i in repeats], BANDS * PER_BAND))
        for i, k in zip(repeats, weighted, strict=True):
            keys[i] = np.union1d(keys[i], k)
    return keys


def _signatures(rows: DataFrame) -> DataFrame:
    """``_lr_row, _id, key, n, bands``: the word sequence's digest, distinct shingles, band keys."""
    schema = pa.schema([(ROW, pa.int64()), ("_id", pa.int64()), ("key", pa.binary()), ("n", pa.int64()), ("bands", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1_500_000):
                words = [word_hashes((t or "").encode("utf-8", "surrogatepass")) for t in part.column("text").to_pylist()]
                sets = [np.unique(shingles_of(w), return_counts=True) for w in words]
                full = [i for i, (s, _) in enumerate(sets) if len(s)]
                bands: list = [[]] * len(sets)
                if full:
                    for i, k in zip(full, band_keys([sets[i] for i in full]), strict=True):
                        bands[i] = k
                yield batch_of({ROW: part.column(ROW), "_id": part.column("_id"), "key": [xxhash.xxh3_128_digest(w.tobytes()) for w in words], "n": [len(s) for s, _ in sets], "bands": bands}, schema)
        give_back()

    return rows.mapInArrow(run, f"{ROW} long, _id long, key binary, n long, bands array<long>")


def _closed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Components of all edges of the task: labels move along edges and jump over themselves until none changes."""
    held = [(b.column("node").to_numpy(), b.column("root").to_numpy()) for b in batches if b.num_rows]
    if not held:
        return
    ends = np.concatenate([np.concatenate(x) for x in zip(*held, strict=True)])
    nodes, place = np.unique(ends, return_inverse=True)
    a, b = place[: len(ends) // 2], place[len(ends) // 2 :]
    label = np.arange(len(nodes))
    while True:
        la, lb = label[a], label[b]
        least = np.minimum(la, lb)
        if (la == lb).all():
            break
        np.minimum.at(label, np.maximum(la, lb), least)
        while (further := label[label]).tobytes() != label.tobytes():
            label = further
    moved = np.flatnonzero(label != np.arange(len(nodes)))
    for i in range(0, len(moved), 100_000):
        part = moved[i : i + 100_000]
        yield pa.RecordBatch.from_arrays([pa.array(nodes[part], pa.int64()), pa.array(nodes[label[part]], pa.int64())], names=["node", "root"])


def components(edges: DataFrame, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """``node, root`` with the smallest node of each component as root, for all nodes with an edge but the roots.

    Up to ``local_edges`` distinct edges are closed in one task, as rounds over so few rows
    cost nothing but the start of their stages. More go in rounds over many tasks. Rounds of two steps: larger neighbours move to a node's smallest neighbour, then
    smaller ones do, until nothing changes. No node's edges are ever gathered into a list.
    """
    now = materialise(edges.select(F.greatest("a", "b").alias("node"), F.least("a", "b").alias("root")).filter("node > root").distinct(), "cc-edges")
    if now.count() <= local_edges:
        out = materialise(now.coalesce(1).mapInArrow(_closed, "node long, root long"), "cc-closed")
        discard(now)
        return out
    state = None
    while True:
        both = now.unionByName(now.select(F.col("root").alias("node"), F.col("node").alias("root")))
        # Minima are written before the join, which then meets two plain shuffles: skew handling can split a hot node's edges.
        least = materialise(both.groupBy("node").agg(F.min("root").alias("_m")).select("node", F.least("_m", "node").alias("_m")), "cc-least")
        large = materialise(both.join(least, "node").filter("root > node").select(F.col("root").alias("node"), F.col("_m").alias("root")).distinct(), "cc-large")
        discard(least)
        least = large.groupBy("node").agg(F.min("root").alias("_m"))
        small_star = large.join(least, "node").filter("root > _m").select(F.col("root").alias("node"), F.col("_m").alias("root"))
        new = materialise(small_star.unionByName(least.withColumnRenamed("_m", "root")).distinct(), "cc-small")
        discard(large)
        discard(now)
        now, before = new, state
        state = tuple(now.agg(F.count("*"), F.bit_xor(F.xxhash64("node", "root"))).first())
        if state == before:
            return now


def _jaccard_rows(sets: list[np.ndarray], leaders: list[int], may_skip) -> Iterator[tuple[int, np.ndarray]]:
    """For each leader in turn, the places of all sets at ``SIMILARITY`` or more, by exact intersection counts."""
    size = np.array([len(s) for s in sets], np.int64)
    _, local = np.unique(np.concatenate(sets), return_inverse=True)
    owner = np.repeat(np.arange(len(sets)), size)
    order = np.argsort(local, kind="stable")
    listed, begin = owner[order], np.concatenate([[0], np.cumsum(np.bincount(local))])
    ends = np.cumsum(size)
    for i in leaders:
        if may_skip(i):
            continue
        mine = local[ends[i] - size[i] : ends[i]]
        lo, n = begin[mine], begin[mine + 1] - begin[mine]
        at = np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
        common = np.bincount(listed[at], minlength=len(sets))
        yield i, np.flatnonzero(common >= SIMILARITY * (size[i] + size - common) - 1e-9)


def link(sets: list[np.ndarray], leaders: list[int]) -> list[int]:
    """The first place of each set's class, over all links of a leader with any set.

    The class of the first leader may grow large, so once it is known its members don't
    lead: a link to it is found from the other end, which leads itself.
    """
    root = list(range(len(sets)))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    hub = leaders[0]
    for i, near in _jaccard_rows(sets, leaders, lambda i: i != hub and find(i) == find(hub)):
        for j in near.tolist():
            a, b = find(i), find(j)
            if a != b:
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(sets))]


def _groups(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[list[dict]]:
    """Runs of rows with equal keys from a sorted partition."""
    held: list[dict] = []
    last = None
    for batch in batches:
        sets = batch.column("h")
        for i, row in enumerate(batch.drop_columns(["h"]).to_pylist()):
            row["h"] = sets[i].values.to_numpy(zero_copy_only=False)
            k = tuple(row[c] for c in keys)
            if held and k != last:
                yield held
                held = []
            last = k
            held.append(row)
    if held:
        yield held


def _verify_whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All links inside each candidate component: ``a, b`` with b the first of a's class."""
    out: list[tuple[int, int]] = []
    for group in _groups(batches, ["root"]):
        group.sort(key=lambda r: r["rep"])
        leaders = sorted(range(len(group)), key=lambda i: (-group[i]["copies"], i))
        first = link([r["h"] for r in group], leaders)
        out += [(r["rep"], group[f]["rep"]) for r, f in zip(group, first, strict=True) if r is not group[f]]
        if len(out) > 50_000:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["a", "b"])
            out = []
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["a", "b"])


def _verify_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links between the leading and the other side of one pair of blocks, as a spanning forest."""
    for group in _groups(batches, ["root", "ub", "mb"]):
        leaders = [i for i, r in enumerate(group) if r["leads"]]
        if leaders and len(leaders) < len(group):
            first = link_all([r["h"] for r in group], leaders)
            out = [(r["rep"], group[f]["rep"]) for r, f in zip(group, first, strict=True) if r["rep"] != group[f]["rep"]]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["a", "b"])


def link_all(sets: list[np.ndarray], leaders: list[int]) -> list[int]:
    """As ``link``, with every leader compared."""
    root = list(range(len(sets)))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for i, near in _jaccard_rows(sets, leaders, lambda i: False):
        for j in near.tolist():
            a, b = find(i), find(j)
            root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(sets))]


def _shingle_rows(rows: DataFrame, members: DataFrame, n_members: int) -> DataFrame:
    """``root, rep, copies, total, h``: the distinct shingles of every candidate, from its whole text."""
    schema = pa.schema([("root", pa.int64()), ("rep", pa.int64()), ("copies", pa.int64()), ("total", pa.int64()), ("h", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 2_000_000):
                sets = [np.unique(shingles_of(word_hashes((t or "").encode("utf-8", "surrogatepass")))).view(np.int64) for t in part.column("text").to_pylist()]
                yield batch_of({**{c: part.column(c) for c in ("root", "rep", "copies", "total")}, "h": sets}, schema)
        give_back()

    near = rows.select(F.col(ROW).alias("rep"), "text").join(small(members, n_members), "rep")
    return near.select("root", "rep", "copies", "total", "text").mapInArrow(run, "root long, rep long, copies long, total long, h array<long>")


def _against_hubs(shingled: DataFrame, hubs: DataFrame) -> DataFrame:
    """``root, rep, hub, n, linked``: every candidate against its component's hub.

    The hub is sent to as many places as the component has ``HUB_SHINGLES``, so a large
    group of copies is spread over many tasks.
    """
    places = F.greatest(F.lit(1), F.ceil(F.col("total") / HUB_SHINGLES)).cast("int")
    sent = shingled.join(hubs.select(F.col("hub").alias("rep")), "rep", "left_semi")
    sent = sent.select("root", F.col("rep").alias("hub"), F.col("h").alias("hub_h"), F.explode(F.sequence(F.lit(0), places - 1)).alias("place"))
    dealt = shingled.withColumn("place", F.pmod(F.xxhash64("rep"), places).cast("int"))
    common = F.size(F.array_intersect("h", "hub_h"))
    return dealt.join(sent, ["root", "place"]).select("root", "rep", "hub", F.size("h").cast("long").alias("n"), (common >= SIMILARITY * (F.size("h") + F.size("hub_h") - common) - 1e-9).alias("linked"))


def _links_in_blocks(big: DataFrame, task_shingles: int) -> DataFrame:
    """Links of components too large for one task; ``big`` has ``root, rep, hub, h, linked``.

    What isn't linked to the hub leads against every member, block by block. Links among
    texts that the hub links join nothing new, so classes come out as if all pairs had been
    compared.
    """
    blocks = big.groupBy("root").agg(*[F.greatest(F.lit(1), F.ceil(F.sum(F.size("h") * c.cast("long")) / max(1, task_shingles // 2))).cast("int").alias(n) for n, c in (("n_m", F.lit(True)), ("n_u", ~F.col("linked")))])
    sided = big.join(blocks, "root").withColumn("_r", F.abs(F.xxhash64("rep") % 1_000_003).cast("int"))
    leading = sided.filter("not linked").select("root", "rep", "h", F.lit(True).alias("leads"), (F.col("_r") % F.col("n_u")).alias("ub"), F.explode(F.sequence(F.lit(0), F.col("n_m") - 1)).alias("mb"))
    others = sided.select("root", "rep", "h", F.lit(False).alias("leads"), F.explode(F.sequence(F.lit(0), F.col("n_u") - 1)).alias("ub"), (F.col("_r") % F.col("n_m")).alias("mb"))
    dealt = leading.unionByName(others).repartition("root", "ub", "mb").sortWithinPartitions("root", "ub", "mb")
    return big.filter("linked and rep <> hub").select(F.col("rep").alias("a"), F.col("hub").alias("b")).unionByName(dealt.mapInArrow(_verify_blocks, "a long, b long"))


def classes(docs: DataFrame, id_col: str = "doc_id", text: str = "text", task_shingles: int = TASK_SHINGLES) -> DataFrame:
    """``_lr_row, _id, class`` for every row of ``docs`` (with the row column): class is a row number.

    Equal word sequences are one text. Texts without a word are alone in their classes.
    """
    rows = docs.select(ROW, F.col(id_col).alias("_id"), F.col(text).alias("text"))
    sig = materialise(_signatures(rows), "near-signatures")
    texts = sig.filter("n > 0").groupBy("key").agg(F.min(ROW).alias("rep"), F.count("*").alias("copies"))
    texts = materialise(texts, "near-texts")
    keyed = sig.select(F.col(ROW).alias("rep"), "n", "bands").join(texts.select("rep", "copies"), "rep")
    bucketed = materialise(keyed.select("rep", F.explode("bands").alias("bucket")), "near-buckets")
    shared = materialise(bucketed.groupBy("bucket").agg(F.min("rep").alias("least"), F.count("*").alias("_n")).filter("_n > 1").select("bucket", "least"), "near-shared")
    candidate = components(bucketed.join(shared, "bucket").filter("rep > least").select(F.col("rep").alias("a"), F.col("least").alias("b")))
    discard(bucketed)
    members = candidate.select(F.col("node").alias("rep"), "root").unionByName(candidate.select(F.col("root").alias("rep"), "root").distinct())
    members = members.join(keyed.select("rep", "n", "copies"), "rep")
    total = materialise(members.groupBy("root").agg(F.sum("n").alias("total")), "near-totals")
    members = materialise(members.join(total, "root").select("rep", "root", "copies", "total"), "near-members")
    shingled = materialise(_shingle_rows(rows, members, members.count()), "near-shingles")
    # The text with most copies stands in the middle of its component. Where all others are linked to it, that settles the class.
    best = F.max(F.struct("copies", (-F.col("rep")).alias("r")))
    hubs = members.groupBy("root").agg(best.alias("_h")).select("root", (-F.col("_h.r")).alias("hub"))
    against = materialise(_against_hubs(shingled, hubs), "near-hubs")
    loose = materialise(against.groupBy("root").agg(F.sum("n").alias("n"), F.count_if(~F.col("linked")).alias("k")).filter("k > 0").select("root", "n"), "near-loose")
    few = small(loose, loose.count())
    labels = against.filter("linked and rep <> hub").join(few, "root", "left_anti").select("rep", F.col("hub").alias("class"))
    rest = shingled.join(few, "root")
    links = rest.filter(F.col("n") <= task_shingles).select(shingled.columns).repartition("root").sortWithinPartitions("root").mapInArrow(_verify_whole, "a long, b long")
    labels = labels.unionByName(links.select(F.col("a").alias("rep"), F.col("b").alias("class")))
    if loose.filter(F.col("n") > task_shingles).limit(1).count():
        big = rest.filter(F.col("n") > task_shingles).join(against.select("rep", "hub", "linked"), "rep").select("root", "rep", "hub", "h", "linked")
        linked = components(_links_in_blocks(materialise(big, "near-big"), task_shingles))
        labels = labels.unionByName(linked.select(F.col("node").alias("rep"), F.col("root").alias("class")))
    labels = materialise(labels, "near-labels")
    discard(shingled, against, loose, members, shared, candidate)
    labelled = texts.select("key", "rep").join(labels, "rep", "left").select("key", F.coalesce("class", "rep").alias("class"))
    labelled = materialise(labelled, "near-labelled")
    discard(labels, texts)
    own = sig.select(ROW, "_id", F.when(F.col("n") > 0, F.col("key")).alias("key")).join(labelled, "key", "left")
    return own.select(ROW, "_id", F.coalesce("class", F.col(ROW)).alias("class"))


def _with_keeper(found: DataFrame) -> DataFrame:
    """Adds the class's smallest id and its row (nulls last), and the class size."""
    found = materialise(found, "near-classes")
    best = F.min(F.struct(F.col("_id").isNull().alias("none"), F.col("_id").alias("id"), F.col(ROW).alias("row")))
    groups = found.groupBy("class").agg(best.alias("_b"), F.count("*").alias("class_size"))
    groups = groups.select("class", F.col("_b.id").alias("class_id"), F.col("_b.row").alias("keep_row"), "class_size").filter("class_size > 1")
    groups = materialise(groups, "near-groups")
    joined = found.join(groups, "class", "left")
    one = F.col("class_size").isNull()
    return joined.select(ROW, "_id", F.when(one, F.col("_id")).otherwise(F.col("class_id")).alias("class_id"), F.when(one, F.col(ROW)).otherwise(F.col("keep_row")).alias("keep_row"), F.coalesce("class_size", F.lit(1).cast("long")).alias("class_size"))


@own_names_aside
def report(docs: DataFrame) -> DataFrame:
    """One row per document: ``doc_id, class_id`` (smallest id of the class), ``class_size, kept``."""
    out = _with_keeper(classes(with_row(docs)))
    return out.select(F.col("_id").alias("doc_id"), "class_id", "class_size", (F.col(ROW) == F.col("keep_row")).alias("kept"))


@own_names_aside
def keep_one(docs: DataFrame) -> DataFrame:
    """``docs`` with one row per class, that of the smallest id; same columns.

    Null ids come last, of equal ids the first row stays; null, empty and blank texts are
    alone in their classes and stay. An empty table gives no rows.
    """
    rows = with_row(docs)
    gone = materialise(_with_keeper(classes(rows)).filter(F.col(ROW) != F.col("keep_row")).select(ROW), "near-gone")
    return rows.join(small(gone, gone.count()), ROW, "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
