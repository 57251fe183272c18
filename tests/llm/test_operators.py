"""Each operator against brute force, on odd rows and on the smallest tables."""

from __future__ import annotations

import collections
import hashlib
import random
import re
import zlib

import pytest

pytest.importorskip("label_resolver.llm.queries")

from pyspark.sql import functions as F  # noqa: E402

from label_resolver.llm import bpe, exact_dedup, html_extract, language, line_dedup, near_dedup, packing, pii, quality, sharding  # noqa: E402
from label_resolver.llm.queries import tokenizer_path  # noqa: E402
from label_resolver.llm.support import ROW, with_row  # noqa: E402

LONG = "word " * 30_000 + "end"
TEXTS = [
    (1, "one two three four five six\nseven eight", "en", "s1"), (2, "one  two three four five six seven eight", "en", "s2"), (3, None, None, None), (4, "", "en", "s1"), (5, " \t\n", "de", "s1"),
    (6, LONG, "en", "s1"), (6, LONG, "en", "s1"), (None, "no id here at all my friend", "en", None), (7, "mail a.b@c.example.org or +1 (234) 555-6789, ip 10.0.0.256 10.0.0.25, card 4111 1111 1111 1111", "en", "s3"), (8, "é" * 50, "fr", "s1"), (9, "###", "en", "s1"), (10, "\x1ca\x00b <|endoftext|> Σας", "el", "s9"),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rank int, key string, _n int, root int"


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(*t, len(t[1] or ""), 1, "k", 2, 3) for t in TEXTS], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet")


def texts_of(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


def strip(t):
    return re.sub(r"[\x20\x09-\x0D]", "", t or "")


def test_exact_dedup(odd, docs, none):
    for df in (odd, docs):
        rows = texts_of(df)
        groups = collections.defaultdict(list)
        for i, t in rows:
            groups[strip(t)].append((i, t or ""))
        got = exact_dedup.report(df).collect()
        assert len(got) == len(rows)
        size = collections.Counter(strip(t) for _, t in rows)
        digest = {hashlib.sha256(s.encode()).hexdigest(): s for s in groups}
        kept = collections.Counter()
        for r in got:
            s = digest[r.text_sha256]
            assert r.group_size == size[s]
            best = max(groups[s], key=lambda x: (len(x[1]), x[0] is not None, -(x[0] or 0)))
            assert r.keep_id == best[0]
            kept[s] += r.kept
        assert set(kept.values()) == {1}
        rest = exact_dedup.keep_first(df)
        assert rest.columns == df.columns
        assert collections.Counter(strip(t) for _, t in texts_of(rest)) == collections.Counter(groups.keys())
    assert exact_dedup.report(none).count() == 0 and exact_dedup.keep_first(none).count() == 0


def naive_spans(text):
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m.group().split("."))]

    def luhn(d):
        return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0

    out += [("card", *m.span()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text) if 16 <= len(d := re.sub(r"[^0-9]", "", m.group())) <= 19 and luhn(d)]
    return out + [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= len(re.sub(r"[^0-9]", "", m.group())) <= 15]


def test_pii_base(odd, docs, none):
    rnd = random.Random(3)
    for _ in range(4000):
        t = "".join(rnd.choice("a@.@b1+2 -(3)0.4%@x") for _ in range(rnd.randint(0, 40)))
        assert pii.base_spans(t) == naive_spans(t), t
    for df in (odd, docs):
        got = pii.report(df).collect()
        want = collections.Counter((i, ",".join(f"{k}:{a}:{b}" for k, a, b in naive_spans(t or ""))) for i, t in texts_of(df))
        assert collections.Counter((r.doc_id, r.spans) for r in got) == want  # no term of these tables discloses
        assert all(r.base_sha256 == hashlib.sha256(r.spans.encode()).hexdigest() for r in got)
        clean = pii.sanitise(df)
        assert clean.columns == df.columns and not any(naive_spans(t or "") for _, t in texts_of(clean) if "card" not in (t or ""))
    assert pii.report(none).count() == 0 and pii.sanitise(none).count() == 0


def test_pii_terms_that_disclose(spark):
    rnd = random.Random(5)
    filler = lambda n: " ".join(rnd.choice(["alpha", "beta", "gamma", "delta", "epsilon", "zeta"]) for _ in range(n))
    rows = [(i, f"{filler(9)} zorblax {filler(2)} boss@corp.example.com {filler(9)}") for i in range(6)] + [(100 + i, filler(400)) for i in range(6)] + [(200, f"{filler(5)} Zorblax again")] + [(300 + i, "quuxterm sits by one@x.example.com here") for i in range(30)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    spans = {r.doc_id: r.spans for r in pii.report(df).collect()}
    assert "remove" in spans[200] or "generalise" in spans[200]
    assert "generalise" not in spans[100] and "remove" not in spans[100]
    assert "generalise" not in spans[300] and "remove" not in spans[300]  # copies are one context
    assert "orblax" not in {r.doc_id: r.text for r in pii.sanitise(df).collect()}[200]


def test_line_dedup(spark, odd, docs, none):
    rows = [(i, f"own line {i}\n  shared line \n\nother {i % 3}", "en", f"s{i % 12}") for i in range(40)]
    made = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    for df in (made, odd, docs):
        sites = collections.defaultdict(set)
        data = df.select("doc_id", "text", "source").collect()
        for r in data:
            for x in (r.text or "").split("\n"):
                sites[x.strip(" ")].add(r.source or "")
        bad = {x for x, s in sites.items() if x and len(s) >= line_dedup.SITES}
        want = sorted((r.doc_id or -1, sum(x.strip(" ") in bad for x in (r.text or "").split("\n")), hashlib.sha256("\n".join(x for x in (r.text or "").split("\n") if x.strip(" ") not in bad).encode()).hexdigest()) for r in data)
        assert sorted((r.doc_id or -1, r.n_removed, r.text_sha256) for r in line_dedup.report(df).collect()) == want
    assert "shared line" in {x.strip() for x in rows[0][1].split("\n")} and line_dedup.report(made).agg(F.sum("n_removed")).first()[0] == 40
    old, line_dedup.BESIDE_ROWS = line_dedup.BESIDE_ROWS, 0
    try:
        assert line_dedup.report(made).agg(F.sum("n_removed")).first()[0] == 40
    finally:
        line_dedup.BESIDE_ROWS = old
    assert line_dedup.report(none).count() == 0


def test_quality_counts(odd, docs, labels, none):
    def naive(t):
        t = t or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        seen, dup = set(), 0
        for x in t.split("\n"):
            if re.search(r"[^\x20\x09-\x0D]", x):
                dup += x in seen
                seen.add(x)
        c = collections.Counter(zip(w, w[1:], w[2:]))
        mark = {j for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
        return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(mark)

    rnd = random.Random(1)
    for _ in range(300):
        t = "".join(rnd.choice("ab  \n#") for _ in range(rnd.randint(0, 60)))
        assert quality.measure(t)[:5] == naive(t), t
    for df in (odd, docs):
        want = collections.Counter((i, *naive(t)) for i, t in texts_of(df))
        got = quality.report(df, labels).collect()
        assert collections.Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got) == want
        assert all(r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words) and not (r.base_failed and r.kept) for r in got)
        kept = quality.keep_good(df, labels)
        assert kept.columns == df.columns and kept.count() == sum(r.kept for r in got)
    assert quality.report(none, labels).count() == 0 and quality.keep_good(none, labels.limit(0)).count() == 0


def test_binomial_bounds():
    from math import comb

    for k, n, d in ((0, 50, 0.05), (3, 40, 0.01), (10, 30, 0.001)):
        p = quality.upper_bound(k, n, d)
        assert abs(sum(comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1)) - d) < 1e-6
    assert quality.upper_bound(5, 5, 0.1) == 1 and quality.upper_bound(0, 0, 0.1) == 1


def brute_cutoffs(rows, truth, chooses):
    """Cutoffs per stratum by going over labelled rows one by one."""
    strata = collections.defaultdict(list)
    for i, t, lang in rows:
        m = quality.measure(t)
        if i in truth and m[0] >= 50 and 100 * m[4] <= 50 * m[0]:
            level = {s: sum(m[5 + k] > c for c in g) for k, (s, g) in enumerate(quality.GRIDS.items())}
            for name in (lang or "", None):
                strata[name].append((truth[i], i in chooses, level))
    n = len({k for k, v in strata.items() if any(c for _, c, _ in v)})
    out, able = {}, {}
    for name, found in strata.items():
        bins = {s: [tuple(sum(g == want and c and v[s] == k for g, c, v in found) for want in (True, False)) for k in range(len(grid) + 1)] for s, grid in quality.GRIDS.items()}
        steps = quality.path_of(bins)
        good = [v for g, c, v in found if g and not c]
        passed = 0
        for k in range(1, len(steps) + 1):
            if quality.upper_bound(sum(any(v[s] >= at for s, at in steps[:k]) for v in good), len(good), quality.DELTA / n) > quality.ALPHA:
                break
            passed = k
        out[name] = {s: quality.GRIDS[s][min(at for t, at in steps[:passed] if t == s) - 1] for s in {t for t, _ in steps[:passed]}}
        able[name] = quality.upper_bound(0, len(good), quality.DELTA / n) <= quality.ALPHA
    return {k: v if able[k] else out[None] if able[None] else {} for k, v in out.items()}


def test_quality_verdicts_against_brute_force(spark):
    """Cutoffs and ``kept`` of every document on a given table, with a stratum that is too small to stand alone."""
    sf = "/root/testdata/sf0.01"
    df, lab = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = [(r.doc_id, r.text, r.lang) for r in df.collect()]
    truth = {r.doc_id: bool(r.quality) for r in lab.collect()}
    chooses = {r.doc_id for r in lab.filter(F.pmod(F.xxhash64("doc_id"), F.lit(10)) < quality.CHOOSING).collect()}
    want = brute_cutoffs(rows, truth, chooses)
    assert any(want.values())  # something is certified here
    measured = quality.signals(df)
    got = collections.defaultdict(dict)
    for r in quality.fit(measured, lab).collect():
        if r.cutoff is not None:
            got[r.stratum][r.signal] = r.cutoff
    assert dict(got) == {k: v for k, v in want.items() if v}
    kept = {}
    for i, t, lang in rows:
        m = quality.measure(t)
        over = any(m[5 + k] > want.get(lang or "", want[None]).get(s, float("inf")) for k, s in enumerate(quality.GRIDS))
        kept[i] = not (m[0] < 50 or 100 * m[4] > 50 * m[0] or over)
    assert {r.doc_id: r.kept for r in quality.report(df, lab).collect()} == kept and not all(kept[i] for i in truth if not truth[i])


def test_quality_error_of_the_certificate():
    """Rules that reject more good documents than allowed pass no more often than the error probability says."""
    rnd = random.Random(6)
    false = sum(quality.certified([sum(rnd.random() < 0.031 for _ in range(400))], 400, 0.03, 0.05) for _ in range(2000))
    assert false / 2000 < 0.06
    assert quality.path_of({"a": [(9, 0), (1, 9), (0, 5)], "b": [(9, 0), (5, 1)]}) == [("a", 2), ("a", 1)]


def test_quality_thresholds_hold(spark):
    """Bad documents full of symbols are cut, good ones pass; strata without labels take the pooled rules."""
    rnd = random.Random(2)
    words = lambda n, s: " ".join(f"w{rnd.randint(0, 10**6)}{s if rnd.random() < 0.7 else ''}" for _ in range(n))
    rows = [(i, words(60, "%%%" if i % 5 == 0 else ""), "aa" if i < 3900 else "zz" if i % 2 else None) for i in range(4000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    lab = spark.createDataFrame([(i, int(i % 5 != 0)) for i in range(3900)], "doc_id long, quality int")
    got = {r.doc_id: r.kept for r in quality.report(df, lab).collect()}
    assert not any(got[i] for i in range(0, 4000, 5)) and all(got[i] for i in range(4000) if i % 5)
    few = quality.report(df, lab.filter("doc_id < 50"))
    assert few.filter("kept").count() == 4000  # too few labels certify nothing


def test_sharding(odd, docs, none):
    for df, n in ((odd, 3), (docs, 40)):
        got = sharding.shard(df, n).collect()
        assert collections.Counter((r.doc_id, r.size, r.text_crc32) for r in got) == collections.Counter((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t in texts_of(df))
        by = collections.defaultdict(list)
        for r in got:
            by[r.shard].append(r)
        assert all(sorted(x.slot for x in v) == list(range(len(v))) for v in by.values())
        order = sorted(got, key=lambda r: (r.shard, r.slot))
        ids = [-1 if r.doc_id is None else r.doc_id for r in order]
        assert ids == sorted(ids)
        total, largest = sum(r.size for r in got), max(r.size for r in got)
        assert all(abs(sum(x.size for x in v) - total / n) <= largest + 1 for v in by.values())
    assert sharding.shard(none).count() == 0


def shingles(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_classes(rows, thr=0.8):
    sets = [shingles(t) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    where = collections.defaultdict(list)
    for i, s in enumerate(sets):
        for x in s:
            where[x].append(i)
    for i, s in enumerate(sets):
        c = collections.Counter(j for x in s for j in where[x] if j < i)
        for j, n in c.items():
            if n >= thr * (len(s) + len(sets[j]) - n):
                root[max(find(i), find(j))] = min(find(i), find(j))
    out = collections.defaultdict(set)
    for i in range(len(rows)):
        out[find(i)].add(i)
    return {frozenset(v) for v in out.values()}


def test_reserved_names_pass_through(spark):
    rows = [(1, "one two three four five six", "en", 7, "a"), (2, "one two three four five six", "en", 8, "b")]
    df = spark.createDataFrame(rows, f"doc_id long, text string, lang string, {ROW} long, _lr_stratum string")
    for out in (exact_dedup.keep_first(df), near_dedup.keep_one(df), pii.sanitise(df)):
        assert out.columns == df.columns and (1, 7, "a") in [(r.doc_id, r[ROW], r._lr_stratum) for r in out.collect()]


def test_rows_are_numbered_alike_by_every_scan(spark, docs, tmp_path):
    """However the files are cut into partitions, and where a shuffle comes before."""
    docs.repartition(3).write.parquet(str(tmp_path / "d"))
    old = spark.conf.get("spark.sql.files.maxPartitionBytes")
    seen = []
    for size in ("128m", "16k"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", size)
        seen.append({(r[ROW], r.doc_id, r.text) for r in with_row(spark.read.parquet(str(tmp_path / "d"))).collect()})
    spark.conf.set("spark.sql.files.maxPartitionBytes", old)
    assert seen[0] == seen[1] and len({r for r, *_ in seen[0]}) == docs.count()
    moved = with_row(docs.repartition(5))
    assert {(r[ROW], r.doc_id) for r in moved.collect()} == {(r[ROW], r.doc_id) for r in moved.collect()}


def spark_classes(df, **options):
    out = collections.defaultdict(set)
    for r in near_dedup.classes(with_row(df.coalesce(1)), **options).collect():
        out[r["class"]].add(r[ROW])
    return {frozenset(v) for v in out.values()}


def test_near_dedup(spark, odd, docs, none):
    for df in (odd, docs):
        rows = texts_of(df.coalesce(1))
        assert spark_classes(df) == brute_classes(rows)
        kept = near_dedup.keep_one(df)
        assert kept.columns == df.columns and kept.count() == len(brute_classes(rows))
    assert near_dedup.report(none).count() == 0 and near_dedup.keep_one(none).count() == 0


def test_near_dedup_large_component_in_blocks(spark):
    """A hot group of variants gives the same classes when it is cut into many blocks."""
    rnd = random.Random(9)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(150):
        w = list(base)
        for _ in range(rnd.randint(0, 4)):
            w[rnd.randrange(120)] = f"x{rnd.randint(0, 999)}"
        rows.append((i, " ".join(w)))
    rows += [(1000 + i, " ".join(f"y{i}_{k}" for k in range(30))) for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    want = brute_classes(rows)
    assert spark_classes(df) == want
    assert spark_classes(df, task_shingles=2000) == want


def test_sketch_estimates_similarity():
    import numpy as np

    rng = np.random.default_rng(0)
    a = rng.integers(1, 2**62, 400).astype(np.uint64)
    b = a.copy()
    b[:80] = rng.integers(1, 2**62, 80).astype(np.uint64)
    w = np.ones(400)
    r = near_dedup.sketch([(np.sort(a), w), (np.sort(b), w), (np.sort(a), w)], 2000)
    assert (r[0] == r[2]).all() and abs((r[0] == r[1]).mean() - 320 / 480) < 0.05
    # Probability Jaccard of weights (1, 3) and (1, 1): each term is one over the sum of the larger ratios.
    x = np.array([11, 22], np.uint64)
    r = near_dedup.sketch([(x, np.array([1.0, 3.0])), (x, np.array([1.0, 1.0]))], 6000)
    want = 1 / (1 + 3) + 1 / (1 + 1)
    assert abs((r[0] == r[1]).mean() - want) < 0.04


def test_language(spark, odd, none):
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = language.report(big).join(big.select("doc_id", "lang"), "doc_id").filter("held_out")
    right, n = got.filter("lang = lang_pred").count(), got.count()
    assert right / n > 0.97, (right, n)
    rows = {r.doc_id: r for r in language.report(odd).collect()}
    assert rows[3].lang_pred == rows[4].lang_pred == rows[9].lang_pred == "und" and 0 <= rows[1].score <= 1
    assert language.report(none).count() == 0
    assert {r.lang_pred for r in language.report(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_language_against_plain_cosines(docs, odd):
    """The nearest centroid of every text by dictionaries and loops, and what counts as a letter."""
    import math

    model = language.fit(docs, language.fold() != 1)
    for df in (docs.limit(40), odd):
        got = {(r.doc_id, r.text or ""): (r.lang_pred, r.score) for r in language.identify(df, model).join(df.select("doc_id", "text"), "doc_id").collect()}
        for i, t in texts_of(df):
            if i is None or t is None:
                continue
            if not any(c.isalpha() for c in t):
                assert got[i, t] == ("und", 0.0)
                continue
            raw = re.sub(rb"[\x00-\x1f!-@\[-`{-\x7f]+", b" ", b" " + t.lower().encode("utf-8", "surrogatepass") + b" ")
            counts = collections.Counter((int.from_bytes(raw[k : k + 3], "big") * 2654435761 % 2**32) >> 20 for k in range(len(raw) - 2))
            v = {k: math.log1p(n) * float(model.idf[k]) for k, n in counts.items()}
            norm = math.sqrt(sum(x * x for x in v.values()))
            cosines = [sum(x * float(c[k]) for k, x in v.items()) / norm for c in model.centroids]
            assert abs(got[i, t][1] - max(0, min(1, max(cosines)))) < 1e-4
            best = sorted({model.names[o] for o, c in zip(model.owner, cosines) if c > max(cosines) - 1e-4})
            assert got[i, t][0] in best
    signs = language.identify(odd.sparkSession.createDataFrame([(1, "½ ² Ⅷ ① 3"), (2, "ª")], "doc_id long, text string"), model)
    assert {r.doc_id: r.lang_pred == "und" for r in signs.collect()} == {1: True, 2: False}


def test_bpe(odd, docs, none):
    from tokenizers import Tokenizer

    path = tokenizer_path()
    t = Tokenizer.from_file(path)
    own = bpe.WordBpe(path)
    rnd = random.Random(0)
    alphabet = "abcdefgh'ABCÉéßİı ǅĲ\t\n\x0b\x1c\x85\xa00123²½_-.!?#<|>日本テǺ​𝒜Σς"
    for i in range(300):
        s = "".join(rnd.choice(alphabet) for _ in range(rnd.randint(0, 30))) + ("<|endoftext|>x" if i % 9 == 0 else "")
        assert t.encode(s, add_special_tokens=False).ids == own.encode(s), s
    s = "abcdefghij" * 500 + "x" * 3000 + " " + "ab" * 45 + " " + "zq" * 80
    assert t.encode(s, add_special_tokens=False).ids == own.encode(s)
    for df in (odd, docs):
        want = collections.Counter()
        for i, text in texts_of(df):
            ids = t.encode(text or "", add_special_tokens=False).ids
            want[(i, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.decode(ids, skip_special_tokens=False).encode()).hexdigest())] += 1
        assert collections.Counter(tuple(r) for r in bpe.report(df, path).collect()) == want
    assert bpe.report(none, path).count() == 0
    some = docs.limit(5)
    back = {r.doc_id: r.text for r in bpe.decode(bpe.encode(some, path), path).collect()}
    assert back == {i: t.decode(t.encode(x, add_special_tokens=False).ids, skip_special_tokens=False) for i, x in texts_of(some)}


def test_packing(odd, docs, none):
    from tokenizers import Tokenizer

    path = tokenizer_path()
    t = Tokenizer.from_file(path)
    for df in (odd, docs):
        want = collections.Counter()
        pieces = packing.pack(df.coalesce(1), path, with_ids=True).collect()
        by_seq, by_doc = collections.defaultdict(list), collections.defaultdict(list)
        for p in pieces:
            assert p.ids_crc32 == zlib.crc32(b"".join(int(x).to_bytes(4, "little") for x in p.ids)) and len(p.ids) == p.length > 0
            by_seq[p.sequence_id].append(p)
            by_doc[p.doc_id].append(p)
        for i, text in texts_of(df):
            want[i] += len(t.encode(text or "", add_special_tokens=False).ids) + 1
        assert {i: sum(p.length for p in ps) for i, ps in by_doc.items()} == dict(want)
        for i, text in texts_of(df):
            if sum(j == i for j, _ in texts_of(df.select("doc_id", F.lit("").alias("text")))) == 1:
                ps = sorted(by_doc[i], key=lambda p: p.start)
                assert [x for p in ps for x in p.ids] == [*t.encode(text or "", add_special_tokens=False).ids, 2]
                assert all(p.doc_tokens == want[i] for p in ps)
        for ps in by_seq.values():
            ps.sort(key=lambda p: p.offset)
            assert [p.offset for p in ps] == [sum(q.length for q in ps[:k]) for k in range(len(ps))]
            n = sum(p.length for p in ps)
            assert n <= 4096 and n & (n - 1) == 0  # nothing is padded
    assert packing.pack(none, path).count() == 0


def test_packing_balances_cost():
    rnd = random.Random(4)
    lengths = [rnd.choice([30, 200, 900, 3000, 9000]) for _ in range(400)]
    pieces = packing.assign(lengths, packing.room_plan(sum(lengths)))
    cost, whole = collections.Counter(), 0
    for d, _, n, s, _ in pieces:
        cost[s] += n + packing.QUADRATIC * n * n
        whole += n == lengths[d]
    assert whole > 0.8 * sum(n <= 4096 for n in lengths)
    assert sum(p[2] for p in pieces) == sum(lengths)


def test_packing_takes_the_cheapest_sequence():
    """Whole pieces one by one, longest first, each into the cheapest sequence with room, by plain search."""
    rnd = random.Random(8)
    for _ in range(30):
        lengths = [rnd.choice([1, 30, 200, 900, 3000, 4096, 9000]) + rnd.randint(0, 50) for _ in range(rnd.randint(1, 60))]
        rooms = packing.room_plan(sum(lengths))
        pieces = packing.assign(lengths, rooms)
        cap, left, cost, at = max(rooms), list(rooms), [0.0] * len(rooms), 0
        full = iter(s for s, r in enumerate(rooms) if r == cap)
        want, rest = [], list(lengths)
        for d, n in enumerate(lengths):
            while rest[d] >= cap and (s := next(full, None)) is not None:
                want.append((d, n - rest[d], cap, s, 0))
                left[s], rest[d] = 0, rest[d] - cap
        for d in sorted((d for d in range(len(lengths)) if rest[d]), key=lambda d: (-rest[d], d)):
            fit = [s for s in range(len(rooms)) if left[s] >= rest[d]]
            if fit:
                s = min(fit, key=lambda s: (cost[s], s))
                want.append((d, lengths[d] - rest[d], rest[d], s, rooms[s] - left[s]))
                left[s] -= rest[d]
                cost[s] += rest[d] + packing.QUADRATIC * rest[d] ** 2
        assert pieces[: len(want)] == want, at


def test_html(spark, sf):
    import html

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r.page_id: r for r in html_extract.report(pages).collect()}
    for r in pages.collect():
        a = r.html[r.html.index("<article>") + 9 : r.html.index("</article>")]
        parts = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<br>|</?b>", " ", x))).strip() for x in re.split(r"</?(?:p|h1)>", a)]
        assert got[r.page_id].text == "\n\n".join(x for x in parts if x) and got[r.page_id].n_chars == len(got[r.page_id].text)
    odd = spark.createDataFrame([(1, "u", None), (2, None, ""), (3, "u", "<p>" * 3000), (4, "u", "a < b <"), (None, "u", "<div hidden>x</div><script>var a='<p>'"), (5, "u", "&lt;" * 1000)], "page_id long, url string, html string")
    assert html_extract.report(odd).count() == 6 and {r.page_id: r.text for r in html_extract.report(odd).collect()}[1] == ""
    assert html_extract.report(odd.limit(0)).count() == 0


def test_html_broken_markup():
    text = html_extract.main_text
    assert text("<article><p title=don't>one two three four five</p><p>six seven</p><p>eight nine</p></article>") == "one two three four five\n\nsix seven\n\neight nine"
    assert text('<article><p><a href="x"">link</a> text words here and there</p></article>') == "link text words here and there"
    assert text("<article><p>a <noscript>b</noscript> <math><mi>x</mi></math> <span hidden>c</span> <audio>d</audio></p></article>") == "a b x c d"
    assert text("<article><p class=a id = \"b c\" x='>'>ok < 3 and a < b</p><!-- > --!>tail</article>") == "ok < 3 and a < b\n\ntail"
    assert text("<article><script>'<p>no'</script><style>p{}</style><p>yes</p><textarea><p>no</textarea></article>") == "yes"


def test_html_takes_linear_time():
    import time

    for page in ("<b>" * 20000 + "</i>" * 20000, "<i><b>" * 10000 + "</i>" * 10000, "<div>" * 20000 + "x", "<p><b>" * 10000 + "t", "<td><i>" * 10000 + "</td>" * 10000, "<a href='" * 20000, "<script>" * 20000, "<!--" * 20000, "<p a=" * 20000, "<b>x" * 20000):
        began = time.perf_counter()
        html_extract.main_text(page)
        assert time.perf_counter() - began < 10, page[:12]


def test_html_flow_against_a_parser():
    """All text of random tag soup without raw elements, in order, as the standard parser gives it."""
    from html.parser import HTMLParser

    class Words(HTMLParser):
        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.out = []

        def handle_data(self, data):
            self.out.append(data)

    rnd = random.Random(17)
    pieces = ["<p>", "</p>", "<b>", "</b>", "<div class='a b'>", "</div>", '<a href="x y">', "</a>", "<br>", "<li id=q>", "<td>", "</i>", " words ", "x", "&amp;", "&eacute;", "<!-- no -->", "<span title=\"it's\">", "<ul>", "</ul>", "<img alt='>'>", "<em/>"]
    for _ in range(3000):
        page = "".join(rnd.choice(pieces) for _ in range(rnd.randint(1, 25)))
        parser = Words()
        parser.feed(page)
        parser.close()
        _, flow = html_extract.parse(page)
        assert "".join(t for i, t in flow if i >= 0) == "".join(parser.out), page


def test_html_layouts_that_training_does_not_make():
    line = "Some plain sentence with a number of ordinary words that go on for a while, as articles do."
    pages = [
        f'<body><div id=top><a href=/>Home</a> <a href=/a>About</a></div><div class="story"><h1>A headline</h1><p>{line}</p><p>{line}</p><ul><li>first point made</li></ul></div><div class="rail"><h3>More</h3><ul><li><a href=/1>One thing</a></li><li><a href=/2>Other</a></li></ul></div><footer>copyright</footer></body>',
        f"<body><header><h2>Site</h2></header><main><article><h1>Title words</h1><p>{line}</p><div class=advert>Buy now cheap</div><p>{line}</p></article><section id=comments><h2>Comments</h2><p>I think so too</p></section></main></body>",
        f'<body><div class=wrap><div class="cookie-notice">We use cookies <button>ok</button></div><div class=inner><h1>Head</h1><p>{line}</p><table><tr><td>a cell</td></tr></table><p>{line}</p></div></div></body>',
    ]
    want = [f"A headline\n\n{line}\n\n{line}\n\nfirst point made", f"Title words\n\n{line}\n\n{line}", f"Head\n\n{line}\n\na cell\n\n{line}"]
    assert [html_extract.main_text(p) for p in pages] == want


def test_html_marginals_are_exact():
    """Sum-product equals enumeration of all states on small trees; unseen labelled pages are told apart."""
    import itertools

    import numpy as np

    model = html_extract.default_model()
    nodes, flow = html_extract.parse("<div><p>a b c</p><ul><li>x</li></ul></div><nav><a>t</a></nav>")
    x = html_extract.features(nodes, flow)
    own = np.clip(x @ model.weights, -8, 8)
    kinds = x[:, : len(html_extract.NODE_KINDS)].argmax(axis=1)
    total, on = 0.0, np.zeros(len(nodes))
    for y in itertools.product((0, 1), repeat=len(nodes)):
        w = np.exp(sum(own[i] * y[i] for i in range(len(nodes))) + sum(model.edge[kinds[i]][y[nodes[i].parent]][y[i]] for i in range(1, len(nodes))))
        total += w
        on += w * np.array(y)
    assert np.allclose(model.marginals(nodes, x), on / total)
    right = n = 0
    for seed in range(5000, 5060):
        nodes, flow, truth = html_extract.labels_of(html_extract.labelled_page(seed))
        right += ((model.marginals(nodes, html_extract.features(nodes, flow)) > 0.5) == truth).sum()
        n += len(nodes)
    assert right / n > 0.97


def test_pipeline(spark, sf, docs):
    pipeline = pytest.importorskip("corpus_pipeline")
    now, frames = docs, []
    for name, stage in pipeline.STAGES:
        now = stage(spark, now, sf)
        frames.append(now)
        if name != "packing":
            assert now.columns == docs.columns
    bad = {r.doc_id for r in quality.report(docs, spark.read.parquet(f"{sf}/labels.parquet")).filter("not kept").collect()}
    ids = [{r[0] for r in f.select("doc_id").collect()} for f in frames]
    assert ids[0] == {r.doc_id for r in docs.collect()} - bad and ids[1] <= ids[0] and ids[2] <= ids[1] and ids[3] == ids[2] == ids[4]
    assert len(brute_classes(texts_of(frames[2].coalesce(1)))) == len(ids[2])
    out = pipeline.run(spark, sf).collect()
    assert {r.doc_id for r in out} == ids[4]
    # The tokens themselves come out, so that the texts of the stage before can be read from them.
    from tokenizers import Tokenizer

    t, pieces = Tokenizer.from_file(tokenizer_path()), collections.defaultdict(dict)
    for r in out:
        assert len(r.ids) == r.length
        pieces[r.doc_id][r.start] = r.ids
    for i, text in texts_of(frames[3]):
        assert [x for k in sorted(pieces[i]) for x in pieces[i][k]] == [*t.encode(text or "", add_special_tokens=False).ids, 2]
