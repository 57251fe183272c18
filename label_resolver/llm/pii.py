"""Personal data: patterns for protected entities, and terms that disclose them.

Four kinds of entities are found by pattern, and the host of a mail address stands for an
organisation, a fifth. Over the corpus, the words of texts with an entity are counted,
whatever their length or script; a word discloses the entity if their pointwise mutual
information reaches a share of the entity's own information content. Disclosing terms are
removed wherever they occur (share above ``REMOVE``) or generalised to the broader word for
what they disclose (above ``GENERALISE``).
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import islice

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import BROADCAST_ROWS, ROW, batch_of, discard, give_back, materialise, own_names_aside, slices, small, with_row

KINDS = ("email", "ip", "card", "phone")
#: What entities can be, and the broader word that a generalised term gives way to.
BROADER = {"email": "person", "ip": "machine", "card": "account", "phone": "person", "organisation": "organisation"}
_CLASSES = tuple(BROADER)
#: Words on either side of an entity that count as its context.
CONTEXT_WORDS = 8
#: Different contexts in which a term must meet an entity before it can disclose it. An organisation is met in many texts
#: by chance, so it takes more.
MIN_CONTEXTS, MIN_ORGANISATION = 3, 6
#: Shares of the entity's information content from which a term is generalised or removed.
GENERALISE, REMOVE = 0.8, 0.95

# The base patterns. Possessive digits only save repeated attempts.
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_TERM = re.compile(r"[^\W\d_]+")
_WORD = re.compile(r"[^\x20\x09-\x0D]+")


def _luhn(digits: str) -> bool:
    odd = sum(map(int, digits[-1::-2]))
    return (odd + sum(d * 2 - 9 * (d > 4) for d in map(int, digits[-2::-2]))) % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """One pass over the at signs: the local part is the run before, back to the last match."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and _LOCAL_END.match(text, start - 1):
            start -= 1
        m = _DOMAIN.match(text, at) if start < at else None
        if m:
            out.append((start, m.end()))
        last = m.end() if m else at + 1
        at = text.find("@", last)
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans of the four kinds, leftmost and non-overlapping within a kind, in the order kind, start."""
    out = [("email", a, b) for a, b in _emails(text)] if "@" in text else []
    if not _DIGIT.search(text):
        return out
    if "." in text:
        out += [("ip", *m.span()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.group().split("."))]
    for m in _CARD.finditer(text):
        digits = m.group().replace(" ", "").replace("-", "")
        if 16 <= len(digits) <= 19 and _luhn(digits):
            out.append(("card", *m.span()))
    if "+" in text:
        out += [("phone", *m.span()) for m in _PHONE.finditer(text) if 8 <= sum(c.isdigit() for c in m.group()) <= 15]
    return out


def _terms(text: str) -> set[str]:
    """The terms of a piece of text, in lower case: the only place that says what a term is."""
    return {t.lower() for t in _TERM.findall(text)}


def _outside(text: str, spans: list) -> str:
    """The text with the given spans blanked, at the same length."""
    out, at = [], 0
    for a, b in sorted((a, b) for _, a, b in spans):
        if b > at:
            out += [text[at:a], " " * (b - max(a, at))]
            at = b
    return "".join([*out, text[at:]])


def _words_before(text: str, at: int) -> list[str]:
    """The last ``CONTEXT_WORDS`` whole words before a place, however long they are."""
    width = 64
    while True:
        start = max(0, at - width)
        words = _WORD.findall(text, start, at)
        if start and _WORD.match(text, start - 1) and _WORD.match(text, start):
            words = words[1:]  # this one begins further left
        if start == 0 or len(words) >= CONTEXT_WORDS:
            return words[-CONTEXT_WORDS:]
        width *= 4


def _words_after(text: str, at: int) -> list[str]:
    return [m.group() for m in islice(_WORD.finditer(text, at), CONTEXT_WORDS)]


def _hashed(text: str) -> int:
    return xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def _contexts(text: str, spans: list) -> dict[tuple[int, int, int], set[str]]:
    """The terms around each entity, by entity, its class and the context, all as numbers."""
    out: dict[tuple[int, int, int], set[str]] = {}
    for kind, a, b in spans:
        before, after = _words_before(text, a), _words_after(text, b)
        here = _hashed(" ".join([*before, "", *after]))
        near = _terms(" ".join(w for w in (*before, *after) if "@" not in w))
        named = [(kind, text[a:b])]
        if kind == "email":
            named.append(("organisation", text[a:b].rpartition("@")[2].lower()))
        for what, name in named:
            out.setdefault((_hashed(f"{what}:{name}"), _CLASSES.index(what), here), set()).update(near)
    return out


def _distinct_texts(docs: DataFrame) -> DataFrame:
    """``_lr_row, text``: one row of each text, copies being texts that differ in white space only."""
    rows = with_row(docs.select("text"))
    keys = materialise(rows.select(ROW, F.md5(F.translate(F.coalesce("text", F.lit("")), " \t\n\x0b\x0c\r", "").cast("binary")).alias("_k")), "pii-texts")
    copied = materialise(keys.groupBy("_k").agg(F.min(ROW).alias("_least"), F.count("*").alias("_n")).filter("_n > 1").select("_k", "_least"), "pii-copied")
    gone = materialise(keys.join(copied, "_k").filter(F.col(ROW) != F.col("_least")).select(ROW), "pii-copies")
    return rows.join(small(gone, gone.count()), ROW, "left_anti")


def _entity_texts(texts: DataFrame) -> DataFrame:
    """``_lr_row, met, terms`` of the texts with an entity: entities with context and terms beside them, and all rated terms."""
    beside = pa.struct([("entity", pa.int64()), ("class", pa.int32()), ("context", pa.int64()), ("near", pa.list_(pa.string()))])
    schema = pa.schema([(ROW, pa.int64()), ("met", pa.list_(beside)), ("terms", pa.list_(pa.string()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in (p for batch in batches for p in slices(batch, "text")):
            out: dict = {ROW: [], "met": [], "terms": []}
            for row, t in zip(part.column(ROW).to_pylist(), part.column("text").to_pylist(), strict=True):
                if t and (spans := base_spans(t)):
                    met = _contexts(t, spans)
                    out[ROW].append(row)
                    out["met"].append([{"entity": e, "class": k, "context": c, "near": sorted(near)} for (e, k, c), near in met.items()])
                    out["terms"].append(sorted(_terms(_outside(t, spans))))
            if out[ROW]:
                yield batch_of(out, schema)

    return texts.mapInArrow(run, f"{ROW} long, met array<struct<entity: long, class: int, context: long, near: array<string>>>, terms array<string>")


def _term_counts(texts: DataFrame, terms: DataFrame, n_terms: int) -> DataFrame:
    """Texts with each candidate term outside entities: ``term, n_term``."""
    few = n_terms <= BROADCAST_ROWS
    wanted = texts.sparkSession.sparkContext.broadcast(frozenset(r[0] for r in terms.toLocalIterator()) if few else None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from collections import Counter

        found: Counter = Counter()

        def counted() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(found.keys(), pa.string()), pa.array(found.values(), pa.int64())], names=["term", "n"])

        for part in (p for batch in batches for p in slices(batch, "text")):
            for t in part.column("text").to_pylist():
                here = _terms(_outside(t, base_spans(t))) if t else set()
                found.update(here if wanted.value is None else here & wanted.value)
            if len(found) > 100_000:
                yield counted()
                found.clear()
        yield counted()

    counts = texts.select("text").mapInArrow(run, "term string, n long")
    return (counts if few else counts.join(terms, "term", "left_semi")).groupBy("term").agg(F.sum("n").alias("n_term"))


def disclosing_terms(docs: DataFrame) -> DataFrame:
    """``term, share, class``: terms with the largest share of an entity's information that they give away, and what it is.

    Everything is counted in distinct texts, and the texts with an entity in its distinct
    contexts, so copies neither prove nor hide anything: a term's count for an entity is its
    contexts with that entity plus its texts without, and so is the number of all texts. A
    term meets an entity in any place of its texts. It needs ``MIN_CONTEXTS`` different
    contexts, beside the entity or in as many texts, and ``MIN_ORGANISATION`` for an
    organisation. Of entities that a term discloses alike the first class counts.
    """
    texts = _distinct_texts(docs)
    holders = materialise(_entity_texts(texts), "pii-contexts")
    met = holders.select(ROW, F.explode("met").alias("_m")).select(ROW, "_m.*")
    entities = met.groupBy("entity").agg(F.countDistinct("context").alias("n_entity"), F.countDistinct(ROW).alias("e_texts"), F.min("class").alias("class"))
    least = F.when(F.col("class") == _CLASSES.index("organisation"), MIN_ORGANISATION).otherwise(MIN_CONTEXTS)
    entities = materialise(entities.withColumn("least", least).filter("n_entity >= least"), "pii-entities")  # the others can't meet a term often enough
    met = met.join(entities.select("entity"), "entity", "left_semi")
    near = met.select("entity", "context", F.explode("near").alias("term")).groupBy("entity", "term").agg(F.countDistinct("context").alias("n_near"))
    both = met.select(ROW, "entity", "context").join(holders.select(ROW, F.explode("terms").alias("term")), ROW)
    pairs = both.groupBy("entity", "term").agg(F.countDistinct("context").alias("n_both"), F.countDistinct(ROW).alias("b_texts"))
    often = (F.col("n_near") >= F.col("least")) | (F.least("n_both", "b_texts") >= F.col("least"))
    pairs = pairs.join(near, ["entity", "term"], "left").join(small(entities, entities.count()), "entity").filter(often)
    pairs = materialise(pairs, "pii-pairs")
    discard(holders)
    candidates = pairs.select("term").distinct()
    n = candidates.count()
    if n == 0:
        return pairs.select("term", F.lit(0.0).alias("share"), "class").limit(0)
    counts = _term_counts(texts, candidates, n)
    rated = pairs.join(counts, "term").crossJoin(F.broadcast(texts.agg(F.count("*").alias("n_texts"))))
    n_all, n_term = F.col("n_entity") + F.col("n_texts") - F.col("e_texts"), F.col("n_both") + F.col("n_term") - F.col("b_texts")
    information = F.log2(n_all / F.col("n_entity"))
    mutual = F.log2(F.col("n_both") * n_all / (F.col("n_entity") * n_term))
    return rated.filter(n_all > F.col("n_entity")).groupBy("term").agg(F.max(F.struct((mutual / information).alias("share"), -F.col("class"))).alias("_x")).select("term", F.col("_x.share").alias("share"), (-F.col("_x.col2")).alias("class")).filter(F.col("share") >= GENERALISE)


def _all_spans(text: str, terms: dict[str, tuple[float, int]]) -> list[tuple[str, int, int]]:
    """Base spans, then those of the terms: ``remove``, or ``generalise-`` and the broader word."""
    spans = base_spans(text)
    if terms:
        for m in _TERM.finditer(_outside(text, spans)):
            if (rated := terms.get(m.group().lower())) is not None:
                share, what = rated
                spans.append(("remove" if share >= REMOVE else f"generalise-{BROADER[_CLASSES[what]]}", *m.span()))
    return spans


#: Column with a row's own disclosing terms, where these are too many to broadcast.
OWN = "_lr_terms"


def _held_terms(rows: DataFrame) -> DataFrame:
    """``_lr_row, term``: the terms that each row could have marked."""
    schema = pa.schema([(ROW, pa.int64()), ("term", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in (p for batch in batches for p in slices(batch, "text")):
            found = [(row, term) for row, t in zip(part.column(ROW).to_pylist(), part.column("text").to_pylist(), strict=True) if t for term in _terms(_outside(t, base_spans(t)))]
            if found:
                yield batch_of(dict(zip((ROW, "term"), zip(*found, strict=True), strict=True)), schema)

    return rows.select(ROW, "text").mapInArrow(run, f"{ROW} long, term string")


class TermSet:
    """Disclosing terms for executors: broadcast while their counted number is small, else joined to the rows that hold them.

    ``docs`` are the rows to work on; ``shared`` is the broadcast, or None where the rows
    have their terms in the column ``OWN``.
    """

    def __init__(self, docs: DataFrame, limit: int = BROADCAST_ROWS):
        terms = materialise(disclosing_terms(docs), "pii-terms")
        self.docs, self.shared = docs, None
        if terms.count() <= limit:
            self.shared = docs.sparkSession.sparkContext.broadcast({r[0]: (r[1], r[2]) for r in terms.select("term", "share", "class").toLocalIterator()})
        else:
            rows = with_row(docs)
            held = _held_terms(rows).join(terms, "term").groupBy(ROW).agg(F.collect_list(F.struct("term", "share", "class")).alias(OWN))
            self.docs = rows.join(materialise(held, "pii-held"), ROW, "left").drop(ROW)


def _own_terms(part: pa.RecordBatch, shared) -> list[dict[str, tuple[float, int]]]:
    """The disclosing terms for each row of a batch."""
    if shared is not None:
        return [shared.value] * part.num_rows
    return [{x["term"]: (x["share"], x["class"]) for x in own or ()} for own in part.column(OWN).to_pylist()]


@own_names_aside
def report(docs: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """The contract's table over every row; base spans stay as they are, terms come after them."""
    terms = TermSet(docs, limit)
    shared = terms.shared
    schema = pa.schema([("doc_id", pa.int64()), *[(f"n_{k}", pa.int64()) for k in KINDS], ("base_sha256", pa.string()), ("spans", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                spans = [_all_spans(t or "", own) for t, own in zip(part.column("text").to_pylist(), _own_terms(part, shared), strict=True)]
                written = [[f"{k}:{a}:{b}" for k, a, b in s] for s in spans]
                base = [[w for w, x in zip(ws, s, strict=True) if x[0] in KINDS] for ws, s in zip(written, spans, strict=True)]
                yield batch_of({
                    "doc_id": part.column("doc_id"), **{f"n_{k}": [sum(x[0] == k for x in s) for s in spans] for k in KINDS},
                    "base_sha256": [hashlib.sha256(",".join(b).encode()).hexdigest() for b in base], "spans": [",".join(w) for w in written],
                }, schema)

    rows = terms.docs.select("doc_id", "text", *([OWN] if shared is None else []))
    return rows.mapInArrow(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string")


def redact(text: str | None, terms: dict[str, tuple[float, int]]) -> str | None:
    """The text with each entity replaced by its kind in brackets and each generalised term by the broader word; removed terms leave nothing. Overlapping spans merge."""
    spans = sorted((a, b, k) for k, a, b in _all_spans(text, terms)) if text else []
    if not spans:
        return text
    out, at = [], 0
    for a, b, kind in spans:
        if a >= at:
            out += [text[at:a], "" if kind == "remove" else f"[{kind.removeprefix('generalise-')}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


@own_names_aside
def sanitise(docs: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """``docs`` with redacted texts and, where the column exists, ``n_chars`` brought up to date; same columns, all rows."""
    terms = TermSet(docs, limit)
    shared = terms.shared

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                fields = [f for f in part.schema if f.name != OWN]
                clean = [redact(t, own) for t, own in zip(part.column("text").to_pylist(), _own_terms(part, shared), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(clean, f.type) if f.name == "text" else part.column(f.name) for f in fields], schema=pa.schema(fields))
        give_back()

    out = terms.docs.mapInArrow(run, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out
