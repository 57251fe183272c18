"""Terms that disclose an entity: copies, short names, distance, tokens and numbers of terms."""

from __future__ import annotations

import random

import pytest

from label_resolver.llm import pii


def filler(rnd, n):
    return " ".join(rnd.choice(["alpha", "beta", "gamma", "delta", "epsilon", "zeta"]) for _ in range(n))


def spans_of(spark, rows):
    return {r.doc_id: r.spans for r in pii.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}


def marked(spans):
    return "remove" in spans or "generalise" in spans


def test_copies_do_not_hide_a_term(spark):
    rnd = random.Random(5)
    rows = [(i, f"{filler(rnd, 9)} zorblax {filler(rnd, 2)} boss@corp.example.com {filler(rnd, 9)}") for i in range(6)]
    rows += [(100 + i, filler(rnd, 400)) for i in range(30)] + [(200, f"{filler(rnd, 5)} Zorblax again")]
    exact = [(1000 + i, rows[0][1]) for i in range(1000)]
    near = [(3000 + i, f"{rows[1][1]} tail{i}") for i in range(1000)]
    for more in ([], exact, near):
        spans = spans_of(spark, rows + more)
        assert marked(spans[200]) and not marked(spans[100]), len(more)


@pytest.mark.parametrize("name", ["kim", "Li", "김", "ß"])
def test_short_names_far_from_the_entity(spark, name):
    """A name of one to three letters, 60 words and more from the entity it discloses."""
    rnd = random.Random(7)
    rows = [(i, f"{name} {filler(rnd, 60 + i)} boss@corp.example.com {filler(rnd, 9)}") for i in range(6)]
    rows += [(100 + i, filler(rnd, 400)) for i in range(30)] + [(200, f"{filler(rnd, 5)} {name} {filler(rnd, 5)}")]
    spans = spans_of(spark, rows)
    at = rows[-1][1].index(name)
    assert spans[200].split(":", 1)[1] == f"{at}:{at + len(name)}" and not marked(spans[100])


def test_terms_inside_an_entity_stay_with_it():
    assert pii.redact("kim met kim@x.org", {"kim": (1.0, 0)}) == " met [email]"
    assert pii.redact("kim met kim@x.org", {"kim": (0.9, 0), "met": (0.85, 4)}) == "[person] [organisation] [email]"


def test_many_candidates_count_the_same_terms(spark, monkeypatch):
    """Tokens with letter-like signs keep their counts when there are too many candidates to broadcast."""
    rnd = random.Random(9)
    rows = [(i, f"{filler(rnd, 9)} zor²blax Ⅷabcd İstanbul {filler(rnd, 2)} boss@corp.example.com {filler(rnd, 9)}") for i in range(6)]
    rows += [(100 + i, f"{filler(rnd, 40)} blax abcd stanbul x{i}") for i in range(30)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    small = {tuple(r) for r in pii.disclosing_terms(df).collect()}
    monkeypatch.setattr(pii, "BROADCAST_ROWS", 0)
    assert {t for t, *_ in small} >= {"zor²blax", "ⅷabcd"} and {tuple(r) for r in pii.disclosing_terms(df).collect()} == small


def test_terms_beyond_the_broadcast_are_joined(spark):
    rnd = random.Random(5)
    rows = [(i, f"{filler(rnd, 9)} zorblax {filler(rnd, 2)} boss@corp.example.com {filler(rnd, 9)}", 1) for i in range(6)]
    rows += [(100 + i, filler(rnd, 400), 1) for i in range(30)] + [(200, f"{filler(rnd, 5)} Zorblax again", 1), (200, "zorblax", 1), (None, "", 1), (7, None, 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_chars long")
    key = lambda f: sorted(f.collect(), key=str)
    assert pii.TermSet(df, limit=0).shared is None
    assert key(pii.report(df, limit=0)) == key(pii.report(df)) and any(marked(r.spans) for r in pii.report(df).collect())
    assert key(pii.sanitise(df, limit=0)) == key(pii.sanitise(df)) and pii.sanitise(df, limit=0).columns == df.columns


def brute_terms(rows):
    """Shares by plain counting, straight from the definition."""
    import math
    import re

    texts = sorted({re.sub(r"[\x20\x09-\x0D]", "", t or ""): t or "" for _, t in reversed(rows)}.values())
    place = {"email": 0, "ip": 1, "card": 2, "phone": 3}
    met, holds = {}, []
    for i, t in enumerate(texts):
        spans = pii.base_spans(t)
        chars = list(t)
        for _, a, b in spans:
            chars[a:b] = " " * (b - a)
        holds.append({w.lower() for w in re.findall(r"[^\W\d_]+", "".join(chars))})
        for kind, a, b in spans:
            left, right = re.findall(r"[^\x20\x09-\x0D]+", " " .join(re.split(r"(?<=[\x20\x09-\x0D])", t[:a])))[-8:], re.findall(r"[^\x20\x09-\x0D]+", t[b:])[:8]
            near = {x.lower() for w in (*left, *right) if "@" not in w for x in re.findall(r"[^\W\d_]+", w)}
            names = [(kind, t[a:b], place[kind], 3)] + ([("organisation", t[a:b].rpartition("@")[2].lower(), 4, 6)] if kind == "email" else [])
            for what in names:
                met.setdefault(what, {}).setdefault((*left, None, *right), []).append((i, near))
    best = {}
    for (_, _, cls, least), contexts in met.items():
        n_e, e_texts = len(contexts), {i for c in contexts.values() for i, _ in c}
        for w in {w for i in e_texts for w in holds[i]}:
            n_both = sum(any(w in holds[i] for i, _ in c) for c in contexts.values())
            n_near = sum(any(w in near for _, near in c) for c in contexts.values())
            b_texts = sum(w in holds[i] for i in e_texts)
            n_term = n_both + sum(w in h for h in holds) - b_texts
            n_all = n_e + len(texts) - len(e_texts)
            if n_e >= least and n_all > n_e and (n_near >= least or min(n_both, b_texts) >= least):
                share = math.log2(n_both * n_all / (n_e * n_term)) / math.log2(n_all / n_e)
                best[w] = max(best.get(w, (-9, 0)), (share, -cls))
    return {(w, round(s, 9), -c) for w, (s, c) in best.items() if s >= pii.GENERALISE}


def test_shares_against_plain_counting(spark):
    """Planted names of people and firms among random texts: the same terms, shares and classes as by hand."""
    rnd = random.Random(12)
    rows = []
    for i in range(400):
        t = filler(rnd, rnd.randint(5, 40))
        if i % 8 == 0:
            p = i // 8 % 5
            t += f" ask {'anna bert carl dora emil'.split()[p]} of firm{'xyz'[p % 3]}corp at p{p}@{'xyz'[p % 3]}.example.com or +1 234 555 0{p}00 {filler(rnd, 6)}"
        if i % 50 == 7:
            t += " carl firmxcorp"
        rows.append((i, t))
    rows += [(1000 + i, rows[0][1]) for i in range(30)] + [(2000, None), (2001, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r["term"], round(r["share"], 9), r["class"]) for r in pii.disclosing_terms(df).collect()}
    assert got == brute_terms(rows) and {t for t, *_ in got} >= {"anna", "emil"}
    spans = spans_of(spark, rows)
    assert marked(spans[57]) and not marked(spans[1])


def test_contexts_hold_whole_words():
    long = "x" * 900
    assert pii._words_before(f"a b {long} c d@e.fg", len(f"a b {long} c ")) == ["a", "b", long, "c"]
    assert pii._words_before(f"{long}yy w", len(f"{long}yy ")) == [f"{long}yy"]
