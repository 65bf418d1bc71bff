"""The training-data operators against brute force, and their defined results on odd input."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from corrjoin.llm import ann, components, fingerprint, langid, linededup, minhash, mixing, packing, quality, queries, tokens, urls
from corrjoin.llm.common import table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def docs_of(spark, texts, **more):
    rows = [(i, t, more.get("lang", "en"), more.get("source", "s"), len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in any column, empty and long texts, repeated rows, and columns whose names operators use inside."""
    long = " ".join(f"word{i % 977}" for i in range(40_000))
    rows = [
        (1, None, None, None, None), (2, "", "en", "a", 0), (3, "one two", "en", "a", 7), (3, "one two", "en", "a", 7),
        (None, "no id at all here", "en", "a", 17), (4, long, "en", "a", len(long)), (5, long + " more", "de", None, len(long) + 5),
        (6, "line\n\n" + "x " * 60 + "\nend", "en", "b", 1), (7, "other\n" + "x " * 60 + "\nend", "en", "b", 1), (8, "123 456", None, "b", 7),
        (9, "é中\U0001f600 <|endoftext|> \x1c x y", "fr", "b", 9),
    ]
    return spark.createDataFrame(rows, DOCS).selectExpr("*", "'x' AS row", "1 AS size", "'r' AS rate", "2 AS component", "3 AS id", "'p' AS part")


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def real(spark, sf):
    return [(r.doc_id, r.text) for r in table(spark, sf, "documents").select("doc_id", "text").collect()]


# ---- 1


def shingles(text):
    w = WORD.findall((text or "").translate(LOWER))
    return frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute_classes(rows):
    sets = {}
    for i, t in rows:
        sets.setdefault(i, shingles(t))
    up = {i: i for i in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for k, i in enumerate(ids):
        for j in ids[k + 1 :]:
            a, b = sets[i], sets[j]
            if a and b and min(len(a), len(b)) * 4 >= 3 * max(len(a), len(b)):
                both = len(a & b)
                if 100 * both >= 75 * (len(a) + len(b) - both):
                    x, y = sorted((root(i), root(j)))
                    up[y] = x
    return {i: (len(sets[i]), root(i), root(i) == i) for i in ids}


def test_near_duplicates_match_brute_force(spark, sf):
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in queries.op1_near_duplicates(spark, sf).collect()}
    assert got == brute_classes(real(spark, sf))


def test_near_duplicates_of_edited_copies(spark):
    """Copies of a base with few and many edits, chains of edits, and pairs just at and below the limit."""
    rng, base = np.random.default_rng(1), [f"w{i}" for i in range(200)]
    texts = []
    for edits in (0, 0, 1, 2, 4, 6, 8, 10, 12, 14):
        for _ in range(4):
            w = list(base)
            for k in rng.choice(200, edits, replace=False):
                w[k] = f"e{rng.integers(1 << 30)}"
            texts.append(" ".join(w))
    w = list(base)
    for step in range(12):
        w = [*w[5:], *[f"c{step}x{k}" for k in range(5)]]
        texts.append(" ".join(w))
    texts += [" ".join(f"q{rng.integers(1 << 30)}" for _ in range(50)) for _ in range(10)]
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.similar(docs_of(spark, texts)).collect()}
    assert got == brute_classes(list(enumerate(texts)))


def test_near_duplicates_on_odd_input(spark, odd, none):
    rows = minhash.similar(odd).collect()
    assert len(rows) == odd.count()
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in rows}
    assert got[1] == (0, 1, True) and got[2] == (0, 2, True) and got[3] == (1, 3, True)
    assert got[None][1] is None and got[None][2] is True
    assert got[5][1] == 4 and not got[5][2]
    assert sum(r.doc_id == 3 for r in rows) == 2
    assert minhash.similar(none).count() == 0


def test_near_duplicates_of_a_template(spark):
    """Documents that share much, but not enough, meet in buckets and leave no pairs; links between them are found all the same."""
    rng = np.random.default_rng(9)
    shared = [f"t{i}" for i in range(150)]
    texts = [" ".join([*shared, *[f"u{x}" for x in rng.integers(0, 1 << 40, 50)]]) for _ in range(150)]
    texts += [texts[k].rsplit(" ", 3)[0] + " changed" for k in range(0, 150, 7)]
    texts += [" ".join([*shared[: 30 + k], *[f"v{x}" for x in rng.integers(0, 40, 30)]]) for k in range(60)]
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.similar(docs_of(spark, texts)).collect()}
    assert got == brute_classes(list(enumerate(texts)))


def test_near_duplicates_with_repeated_ids(spark):
    """Repeated rows count once, and rows of one id with several texts are one node."""
    words = [f"w{i}" for i in range(100)]
    a, b, other = " ".join(words), " ".join([*words[:97], "x", "y", "z"]), " ".join(f"o{i}" for i in range(100))
    half = " ".join([*words[:60], *[f"h{i}" for i in range(40)]])
    rows = [(5, a), (5, a), (7, b), (7, other), (7, other), (9, other), (3, half), (3, half), (3, half)]
    got = {(r.doc_id, r.component_id) for r in minhash.similar(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(5, 5), (7, 5), (9, 5), (3, 3)}


def test_long_texts_are_hashed_in_windows(monkeypatch):
    import pyarrow as pa

    from corrjoin.llm.common import utf8

    rng = np.random.default_rng(10)
    text = " ".join("w" * int(n) for n in rng.integers(1, 60, 400)) + "  " + "z" * 300 + "\tend "
    (whole,) = minhash.shingle_sets(*utf8(pa.array([text])))
    for window in (7, 64, 1000):
        monkeypatch.setattr(minhash, "WINDOW", window)
        (cut,) = minhash.shingle_sets(*utf8(pa.array([text])))
        assert (cut == whole).all()


def test_ranges_of_sets(spark):
    sizes = [1, 2, 383, 384, 385, 511, 512, 513, 1024, 1025, 70_000]
    got = [r.b for r in spark.createDataFrame([(n,) for n in sizes], "n long").select(minhash.bits_of(F.col("n")).alias("b")).collect()]
    assert got == [minhash.range_bits(n) for n in sizes] == [0, 0, 0, 0, 0, 0, 0, 1, 1, 2, 8]


def test_vectorised_shingles(spark):
    import pyarrow as pa

    from corrjoin.llm.common import utf8

    texts = ["A b  c\td e f", "", "  ", "a B C D E F ", "Été à la mer du nord", "x"]
    at, data = utf8(pa.array(texts))
    assert [len(s) for s in minhash.shingle_sets(at, data)] == [len(shingles(t)) for t in texts]
    a, b = list(minhash.shingle_sets(*utf8(pa.array(["a b c d e f", "A B C  D E F"]))))
    assert (a == b).all()


def test_components(spark):
    rng = np.random.default_rng(2)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (220, 2))] + [(1000 + k, 1001 + k) for k in range(40)]
    up = {}

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        x, y = sorted((root(a), root(b)))
        up[y] = x
    got = {r.id: r.component for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: root(x) for a, b in edges if a != b for x in (a, b)}


# ---- 2


def exact_ids(text):
    return tokens.Encoder.own().exact.encode(text or "", add_special_tokens=False).ids


def test_token_counts_match_the_library(spark, sf):
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in queries.op2_token_counts(spark, sf).collect()}
    assert got == {i: (len((t or "").encode()), len(exact_ids(t)), len(exact_ids(t)) > 1024) for i, t in real(spark, sf)}


def test_token_counts_on_odd_input(spark, odd, none):
    got = sorted((r.doc_id or 0, r.n_bytes, r.n_tokens) for r in tokens.count_tokens(odd).collect())
    assert got == sorted((r.doc_id or 0, len((r.text or "").encode()), len(exact_ids(r.text))) for r in odd.select("doc_id", "text").collect())
    assert tokens.count_tokens(none).count() == 0


def test_small_chunks_are_spliced_and_widened(spark):
    rng = np.random.default_rng(3)
    hard = "z" * 900 + " plain words follow it " * 30 + "\n\n  " * 100 + "it's we'll 12 3456 " * 40
    texts = ["".join(rng.choice(list("abc  \n'1.,é")) for _ in range(3000)), hard, "a b " * 800, " " * 2000, "y" * 3000]
    got = {r.doc_id: r.n_tokens for r in tokens.count_tokens(docs_of(spark, texts), chunk=400, overlap=16).collect()}
    assert got == {i: len(exact_ids(t)) for i, t in enumerate(texts)}
    for t in texts:
        assert tokens.Encoder.own().whole(t, chunk=400, overlap=16) == exact_ids(t)


def test_fast_encoder_equals_the_library():
    rng = np.random.default_rng(4)
    letters = list("abcXYZ019 \t\n\r.,;:!?'\"()[]<>|@#$%&*-_=+/\\éüßłž")
    for _ in range(300):
        t = "".join(rng.choice(letters) for _ in range(rng.integers(1, 200)))
        assert tokens.Encoder.own().ids(t) == exact_ids(t)


# ---- 3


def test_mixing_meets_targets(spark, sf):
    rows = queries.op3_mixing(spark, sf).collect()
    assert all(0 <= r.taken <= 3 * r.size and (r.size == 0 or r.taken % r.size == 0) for r in rows)
    total = sum(r.size for r in rows)
    assert sum(r.taken for r in rows) == pytest.approx(total, rel=0.1)
    assert sum({(r.source_size, r.target): r.target for r in rows}.values()) == pytest.approx(total, rel=1e-9)


def test_mixing_water_level(spark):
    """Sizes 1, 1000 and 10, weights 1, 2, 3: the small sources stop at three times their size, the rest goes to the large."""
    rows = [(i, "w " * n, "en", s, 0) for i, (s, n) in enumerate((("a", 1), ("b", 1000), ("c", 10)))]
    got = {r.source: r.target for r in mixing.source_rates(spark.createDataFrame(rows, DOCS), mixing.words(F.col("text"))).collect()}
    assert got == {"a": 3.0, "c": 30.0, "b": 978.0}


def test_mixing_on_odd_input(spark, odd, none):
    out = mixing.with_copies(odd, mixing.words(F.col("text")))
    assert out.count() == odd.count()
    assert out.where("source is null").select("mix_source_size").distinct().count() == 1
    mixed = mixing.mix(odd)
    assert mixed.columns == odd.columns
    assert sorted(map(repr, mixed.collect())) == sorted(map(repr, mixing.mix(odd).collect()))
    assert mixing.mix(none).count() == 0


# ---- 4


def judged(url, rules=urls.RULES):
    if url is None or "://" not in url:
        host = path = ""
    else:
        rest = url.split("://", 1)[1]
        host = re.match(r"[^/?#]*", rest)[0]
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = host.translate(LOWER)
    fits = [(len(h + p), h + p, v) for v, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = min(fits, key=lambda f: (-f[0], f[1]), default=(0, None, urls.DEFAULT))
    return host, path, best[1], best[2]


def test_urls_match_brute_force(spark):
    hosts = ["net", "example.net", "a.b.example.net", "example.com", "xexample.com", "org", "a.org", "NET", "", "net.", "EXAMPLE.Net:80", "x..org", "de.example.com"]
    paths = ["", "/", "/en/", "/en/x", "/de/y?q=/en/", "/fr/#a", "?x", "#/en/", "/EN/"]
    all_urls = [None, "", "no scheme", "http://", "http:/net/", *[f"https://{h}{p}" for h in hosts for p in paths], "http://net/://org/fr/"]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate([*all_urls, *all_urls])], "page_id long, url string").selectExpr("*", "'x' AS html", "'h' AS host", "1 AS key", "2 AS part")
    rules = [*urls.RULES, ("block", "b.example.net", "/"), ("allow", "a.b.example.net", "/en/x"), ("block", "example.net", "/e")]
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judge(pages, urls.rule_table(spark, rules), parts=3).collect()}
    assert got == {i: judged(u, rules) for i, u in enumerate([*all_urls, *all_urls])}


def test_urls_without_pages_or_rules(spark):
    pages = spark.createDataFrame([(1, "http://a.net/")], "page_id long, url string")
    assert urls.judge(pages.limit(0), urls.rule_table(spark)).count() == 0
    assert urls.judge(pages, urls.rule_table(spark, [("block", "zz", "/")])).first().verdict == "allow"
    assert urls.judge(pages, urls.rule_table(spark).limit(0)).first().rule is None


# ---- 5


def test_language_is_right_on_held_out_text(spark):
    sf = "/root/testdata/sf0.01"
    got = queries.op5_language_id(spark, sf).join(table(spark, sf, "documents"), "doc_id")
    rows = got.where("held_out").collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got.select("doc_id", "held_out").collect())
    assert sum(r.lang == r.lang_pred for r in rows) >= 0.97 * len(rows)
    assert all(0 <= r.score <= 1 for r in rows)


def test_language_on_odd_input(spark, odd, none):
    model = langid.train(["the cat sat", "der hund lief"] * 3, ["en", "de"] * 3)
    got = {r.doc_id: r for r in langid.identify(odd, model).collect()}
    assert got[1].lang_pred == got[2].lang_pred == got[8].lang_pred == "und"
    assert got[1].score == 0
    assert got[3].lang_pred in ("en", "de")
    assert langid.identify(none, model).count() == 0
    assert {r.lang_pred for r in langid.identify(odd, None).collect()} == {"und"}
    assert langid.fit(none) is None
    assert langid.train(["x"], ["en"]).languages == ["en"]
    assert langid.label(odd, model).columns == [*odd.columns, "lang_pred", "score"]


def test_folded_scores_equal_the_kernel():
    """The one matrix gives what kernels with landmarks, the Nystrom map and ridge weights give."""
    rng = np.random.default_rng(5)
    texts = ["".join(rng.choice(list("abcdef "), 60)) for _ in range(12)]
    ps = [langid.places(t) for t in texts]
    model = langid.train(texts, ["a", "b"] * 6, landmarks=12)
    k = lambda x, y: len(np.intersect1d(x, y)) / math.sqrt(len(x) * len(y))
    order = [*range(0, 12, 2), *range(1, 12, 2)]
    marks = [ps[i] for i in sorted(order)]
    kmm = np.array([[k(a, b) for b in marks] for a in marks])
    values, vectors = np.linalg.eigh(kmm)
    root = vectors / np.sqrt(values)
    phi = np.array([[k(p, m) for m in marks] for p in ps]) @ root
    y = np.array([[1.0 if lang == c else -1.0 for c in "ab"] for lang in ["a", "b"] * 6])
    beta = np.linalg.solve(phi.T @ phi + langid.RIDGE * np.eye(len(marks)), phi.T @ y)
    assert model.scores(ps) == pytest.approx(phi @ beta, abs=1e-3)


# ---- 6


def brute_fingerprints(rows):
    rows = sorted(rows)
    out = {}
    for k, (i, t) in enumerate(rows):
        following = rows[(k + 1) % len(rows)][1] or ""
        t = t or ""
        gone = len(t) // 4
        edited = t[: len(t) - gone] + following[:gone]
        a, b = fingerprint.fingerprint(t), fingerprint.fingerprint(edited)
        out[i] = (len(t), hashlib.sha256(edited.encode()).hexdigest(), a, b, fingerprint.likeness(a, b), fingerprint.likeness(a, fingerprint.fingerprint(following)))
    return out


def test_fingerprints_match_brute_force(spark, sf):
    docs = table(spark, sf, "documents")
    for ranges in (1, 7):
        got = {r.doc_id: (r.n_chars, r.edited_sha256, r.fingerprint, r.edited_fingerprint, r.near_edited, r.near_next) for r in fingerprint.fingerprint_corpus(docs, ranges).collect()}
        assert got == brute_fingerprints(real(spark, sf))


def test_fingerprint_separates(spark, sf):
    rows = fingerprint.fingerprint_corpus(table(spark, sf, "documents").where("n_chars > 400")).collect()
    assert np.median([r.near_edited for r in rows]) > 0.4
    assert np.median([r.near_next for r in rows]) < 0.1


def test_spans_and_extensions():
    rng = np.random.default_rng(6)
    for _ in range(20):
        a, b = ("".join(rng.choice(list("abé"), 80)) for _ in range(2))
        p, q = fingerprint.Prefixes.of(a), fingerprint.Prefixes.of(b)
        for _ in range(30):
            i, j, n = (int(x) for x in rng.integers(0, 40, 3))
            assert fingerprint.span_equal(p, i, q, j, n) == (a[i : i + n] == b[j : j + n])
            n = 0
            while i + n < 80 and j + n < 80 and a[i + n] == b[j + n]:
                n += 1
            assert fingerprint.longest_common_extension(p, i, q, j) == n


def test_fingerprints_on_odd_input(spark, odd, none):
    rows = fingerprint.fingerprint_corpus(odd, 3).collect()
    assert len(rows) == odd.count()
    got = {r.doc_id: r for r in rows}
    assert got[1].n_chars == 0 and got[1].near_edited == 1.0 and got[1].near_next == 1.0
    assert fingerprint.fingerprint_corpus(none, 3).count() == 0
    one = fingerprint.fingerprint_corpus(docs_of(spark, ["alone in here"]), 3).first()
    assert one.near_next == 1.0


# ---- 7


def check_pieces(rows, texts, window=packing.WINDOW):
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        by_sequence[r.sequence_id].append(r)
    assert set(by_doc) == set(texts)
    for i, pieces in by_doc.items():
        ids = [*exact_ids(texts[i]), 1]
        at = 0
        for r in sorted(pieces, key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(np.array(ids[at : at + r.length], "<u4").tobytes())
            at += r.length
        assert at == len(ids)
    padding = 0
    for pieces in by_sequence.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == at and r.length > 0
            at += r.length
        assert at <= window
        padding += window - at
    return padding, len(by_sequence)


def test_packing_is_whole_and_tight(spark, sf):
    padding, n = check_pieces(queries.op7_packing(spark, sf).collect(), dict(real(spark, sf)))
    assert padding < packing.WINDOW
    assert n > 20


def test_packing_of_many_small_splits(spark, sf, monkeypatch):
    """Last windows of tasks meet: at most one window with room for each group of tasks."""
    docs, texts = table(spark, sf, "documents").repartition(37, "doc_id"), dict(real(spark, sf))
    assert check_pieces(packing.pack(docs).collect(), texts)[0] < packing.WINDOW
    monkeypatch.setattr(packing, "MERGED", 8)
    assert check_pieces(packing.pack(docs).collect(), texts)[0] < 5 * packing.WINDOW
    assert check_pieces(packing.pack(docs, window=64).collect(), texts, 64)[0] < 5 * 64


def test_packing_in_small_blocks(spark):
    rng = np.random.default_rng(7)
    texts = [" ".join(["ab"] * int(k)) for k in rng.integers(0, 90, 400)]
    padding, n = check_pieces(packing.pack(docs_of(spark, texts).coalesce(1), window=64, block=50).collect(), dict(enumerate(texts)), 64)
    assert padding <= 0.1 * n * 64


def test_best_fit_takes_the_tightest_window():
    assert packing.best_fit([7, 5, 4, 3, 2], 10) == [[0, 3], [1, 2]] + [[4]]
    rng = np.random.default_rng(8)
    for _ in range(30):
        sizes = [int(x) for x in rng.integers(1, 33, 60)]
        rooms, want = [], []
        for i in sorted(range(60), key=lambda i: -sizes[i]):
            fit = [w for w in range(len(rooms)) if rooms[w] >= sizes[i]]
            if fit:
                w = min(fit, key=lambda w: rooms[w])
                rooms[w] -= sizes[i]
            else:
                rooms.append(32 - sizes[i])
        got = packing.best_fit(sizes, 32)
        assert sorted(sum(sizes[i] for i in w) for w in got) == sorted(32 - x for x in rooms)
        assert sorted(i for w in got for i in w) == list(range(60))


def test_packing_on_odd_input(spark, odd, none):
    rows = packing.pack(odd).collect()
    assert sum(r.length for r in rows) == sum(len(exact_ids(r.text)) + 1 for r in odd.select("text").collect())
    assert packing.pack(none).count() == 0


# ---- 8


def test_neighbours_reach_recall(spark, sf):
    rows = table(spark, sf, "embeddings")
    q = ann.query_rows(rows)
    found, true = ann.search(rows, q), ann.search(rows, q, exact=True)
    assert ann.recall(found, true).first().recall >= 0.9
    x = {r.vec_id: np.array(r.embedding, float) for r in rows.collect() if r.embedding is not None}
    want = {}
    for i in (i for i in x if i % 100 == 0):
        near = sorted((math.dist(x[i], v), j) for j, v in x.items() if j != i)[:10]
        want |= {(i, k + 1): (j, d) for k, (d, j) in enumerate(near)}
    got = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in true.collect()}
    assert {k: v[0] for k, v in got.items()} == {k: v[0] for k, v in want.items()}
    assert all(got[k][1] == pytest.approx(want[k][1], abs=1e-12) for k in want)


def test_neighbours_on_odd_input(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0, 0.0]), (100, [0.0, 0.0, 0.0]), (200, None), (300, [nan, 1.0, 0.0]), (400, [None, 1.0, 0.0]), (1, [1.0, 0.0, 0.0]), (2, [1.0, 0.0, 0.0]), (2, [1.0, 0.0, 0.0]), (3, [inf, 0.0, 0.0]), (4, [0.9, 0.1, 0.0]), (5, [1.0, 0.0]), (None, [1.0, 0.0, 0.0]), (6, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 AS rank", "2 AS distance")
    got = [(r.query_id, r["rank"], r.vec_id) for r in ann.search(df, ann.query_rows(df), exact=True).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1), (0, 2, 2), (0, 3, 2), (0, 4, 4)]
    assert ann.search(df.limit(0), df.limit(0)).count() == 0


def test_neighbours_are_ten_or_all(spark):
    """Few rows, far copies and odd rows on the hashed path: every query that takes part has min(10, others) rows, the nearest."""
    rng = np.random.default_rng(14)
    far = rng.standard_normal(64).tolist()
    few = [(i * 50, rng.standard_normal(64).tolist()) for i in range(8)] + [(900, [float("nan")] * 64), (901, None), (1000, [0.0] * 64)]
    hot = [(i * 100, rng.standard_normal(64).tolist()) for i in range(20)] + [(10_001 + 2 * i, far) for i in range(30)]
    for rows in (few, hot):
        df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
        got = ann.search(df, ann.query_rows(df))
        counts = {r.query_id: r["count"] for r in got.groupBy("query_id").count().collect()}
        assert counts == ({i: 7 for i in (0, 100, 200, 300)} if rows is few else {i * 100: 10 for i in range(20)})
    both = [{(r.query_id, r["rank"]): r.vec_id for r in ann.search(df, ann.query_rows(df), exact=e).collect()} for df in [spark.createDataFrame(few, "vec_id long, embedding array<double>")] for e in (False, True)]
    assert both[0] == both[1]


def test_query_rows_of_one_id_are_one_query(spark):
    rows = [(0, [1.0, 0.0]), (0, [0.9, 0.1]), (0, None), (1, [1.0, 0.1]), (2, [0.0, 1.0]), (2, [0.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    for exact in (False, True):
        got = [(r.query_id, r["rank"], r.vec_id, round(r.score, 6)) for r in ann.search(df, ann.query_rows(df), exact=exact).orderBy("rank").collect()]
        assert got == [(0, 1, 1, round(math.hypot(0.1, 0.0), 6)), (0, 2, 2, round(math.hypot(0.9, 0.9), 6)), (0, 3, 2, round(math.hypot(0.9, 0.9), 6))]


def test_rotation_keeps_lengths():
    x = np.random.default_rng(9).standard_normal((5, 48)).astype(np.float32)
    assert np.linalg.norm(ann.rotate(x, ann.signs(48, 1)[0]), axis=1) == pytest.approx(np.linalg.norm(x, axis=1), rel=1e-4)


# ---- 9


def model_of(spark, texts):
    return quality.with_probabilities(docs_of(spark, texts))


def kneser_ney(texts, order, start):
    """Interpolated modified Kneser-Ney by dictionaries: the log probability of a sequence."""
    counts = {order: Counter()}
    for t in texts:
        padded = [start] * (order - 1) + list(t)
        counts[order].update(tuple(padded[k : k + order]) for k in range(len(t)))
    for n in range(order - 1, 0, -1):
        counts[n] = Counter()
        for gram, k in counts[n + 1].items():
            counts[n][gram[1:]] += k if n > 1 and gram[1] == start else 1
    off, total, held = {}, Counter(), Counter()
    for n, table in counts.items():
        of = [sum(k == x for k in table.values()) for x in (1, 2, 3, 4)]
        y = of[0] / (of[0] + 2 * of[1]) if all(of) else 0
        d = [min(max(x - (x + 1) * y * of[x] / of[x - 1], 0.05), x - 0.05) for x in (1, 2, 3)] if all(of) else [0.5, 1.0, 1.5]
        for gram, k in table.items():
            off[gram] = d[min(k, 3) - 1]
            total[n, gram[:-1]] += k
            held[n, gram[:-1]] += off[gram]

    def p(gram):
        n, context = len(gram), gram[:-1]
        lower = p(gram[1:]) if n > 1 else 1 / (len(counts[1]) + 1)
        if not total[n, context]:
            return lower
        return (counts[n][gram] - off.get(gram, 0) + held[n, context] * lower) / total[n, context]

    def log_p(t):
        padded = [start] * (order - 1) + list(t)
        return sum(math.log(p(tuple(padded[k : k + order]))) for k in range(len(t)))

    return log_p


def test_characters_match_brute_force(spark):
    rng = np.random.default_rng(20)
    texts = ["".join(rng.choice(list("abcd "), rng.integers(1, 60))) for _ in range(25)] + ["a"] * 9 + ["b", "abab"]
    others = ["b", "a", "xyz", "ab cd", "".join(rng.choice(list("abcde "), 50)), *texts[:5]]
    log_p = kneser_ney(texts, quality.ORDER, None)
    got = {r.doc_id: r.log_p for r in quality.score(docs_of(spark, others), model_of(spark, texts)).collect()}
    assert got == {i: pytest.approx(log_p(t), rel=1e-9) for i, t in enumerate(others)}


def test_words_match_brute_force(spark, monkeypatch):
    """With entries that are sent and entries that join by shuffle."""
    from corrjoin.llm import wordlm

    rng = np.random.default_rng(21)
    texts = [" ".join(rng.choice(list("abcdefg"), rng.integers(1, 40))) for _ in range(25)] + ["a"] * 9 + ["b", "a b a b"]
    others = ["b", "a", "x y z", "a b x c d", " ".join(rng.choice(list("abcdefgh"), 50)), *texts[:5]]
    log_p = kneser_ney([t.split() for t in texts], 3, None)
    monkeypatch.setattr(wordlm, "fold", lambda: F.lit(0))
    for often in (200_000, 5):
        monkeypatch.setattr(wordlm, "OFTEN", often)
        docs = docs_of(spark, others)
        scores = {r.key: r.word_log_p for r in wordlm.WordModel(docs_of(spark, texts)).score(docs).collect()}
        got = {r.doc_id: scores[r.key] for r in docs.select("doc_id", wordlm.key().alias("key")).collect()}
        assert got == {i: pytest.approx(log_p(t.split()), rel=1e-9) for i, t in enumerate(others)}


def kneser_ney_of_folds(folds):
    """For each fold its log probability by dictionaries; how much is held back follows from all folds together."""
    tag = [[[(f, w) for w in t] for t in texts] for f, texts in enumerate(folds)]
    counts = {3: Counter(), 2: Counter(), 1: Counter()}
    for f, texts in enumerate(tag):
        for t in texts:
            padded = [(f, None)] * 2 + t
            counts[3].update(tuple(padded[k : k + 3]) for k in range(len(t)))
    for n in (2, 1):
        for gram, k in counts[n + 1].items():
            counts[n][gram[1:]] += k if n > 1 and gram[1][1] is None else 1
    d, total, held = {}, Counter(), Counter()
    for n, table in counts.items():
        d[n] = quality.discounts([sum(k == x for k in table.values()) for x in (1, 2, 3, 4)])
        for gram, k in table.items():
            context = (n, gram[-1][0], gram[:-1])
            total[context] += k
            held[context] += d[n][min(k, 3) - 1]
    size = [sum(gram[0][0] == f for gram in counts[1]) + 1 for f in range(len(folds))]

    def p(gram):
        n, f = len(gram), gram[-1][0]
        lower = p(gram[1:]) if n > 1 else 1 / size[f]
        context, k = (n, f, gram[:-1]), counts[n][gram]
        return (k - (d[n][min(k, 3) - 1] if k else 0) + held[context] * lower) / total[context] if total[context] else lower

    def log_p(f):
        return lambda t: sum(math.log(p(tuple(([(f, None)] * 2 + [(f, w) for w in t])[k : k + 3]))) for k in range(len(t)))

    return [log_p(f) for f in range(len(folds))]


def test_words_in_rounds_match_brute_force(spark, monkeypatch):
    """With several rounds and parts, hot words dealt over parts, common words sent and others joined, two folds, and a round's positions a share of all."""
    from corrjoin.llm import wordlm

    rng = np.random.default_rng(22)
    words = [*"abcdef", "\u00e9t\u00e9", "w" * 70, "w" * 71, "eight888", "eight8889", *[f"rare{k}" for k in range(60)]]
    chance = np.array([30.0] * 2 + [5] * 4 + [1] * (len(words) - 6))
    texts = [" ".join(rng.choice(words, rng.integers(1, 60), p=chance / chance.sum())) for _ in range(60)] + ["a"] * 9 + ["b", "a b a b"]
    others = ["b", "\ta\n", "x y z", "a b x c d", " \n", "", None, " ".join(rng.choice([*words, "zz"], 50)), *texts[:20]]
    for name, value in (("FEW", 0), ("HOT", 2), ("OFTEN", 9), ("ROUNDS", 4), ("COUNT_ROUNDS", 3), ("PART", 100)):
        monkeypatch.setattr(wordlm, name, value)
    trusted, docs = docs_of(spark, texts), docs_of(spark, [*others])
    folds = {r.doc_id: r.f for r in docs_of(spark, [*texts, *others]).select("doc_id", wordlm.fold().alias("f")).collect()}
    by_fold = [[t.split() for i, t in enumerate(texts) if folds[i] == f] for f in range(2)]
    log_p = kneser_ney_of_folds(by_fold)
    model = wordlm.WordModel(trusted, docs)
    assert len(model.parts.value.hot) and model.parts.value.deal.max() > 1
    scores = {r.key: (r.n_words, r.word_log_p) for r in model.score(docs.unionByName(docs)).collect()}
    got = {r.doc_id: scores.get(r.key) for r in docs.select("doc_id", wordlm.key().alias("key")).collect()}
    assert got == {i: (len(t.split()), pytest.approx(log_p[1 - folds[i]](t.split()), rel=1e-9)) if (t or "").split() else None for i, t in enumerate(others)}
    # Trusted texts that are among those scored move once.
    named = trusted.withColumn("trusted", F.lit(True))
    scores = {r.key: (r.n_words, r.word_log_p) for r in model.score(named).collect()}
    got = {r.doc_id: scores[r.key] for r in trusted.select("doc_id", wordlm.key().alias("key")).collect()}
    assert got == {i: (len(t.split()), pytest.approx(log_p[1 - folds[i]](t.split()), rel=1e-9)) for i, t in enumerate(texts)}
    rows = wordlm.WordModel.texts(docs.withColumn("trusted", F.lit(False)), "trusted")
    sent = [sum(len(r.u) // 8 for r in rows.mapInArrow(wordlm.sent(model.parts, wordlm.LOOKUP, k, 4), wordlm.MEET).where(F.col("kind") == wordlm.LOOKUP).collect()) for k in range(4)]
    assert sum(sent) == sum(len((t or "").split()) for t in others)
    assert max(sent) <= 0.5 * sum(sent)


def test_probabilities_sum_to_one(spark):
    rng = np.random.default_rng(10)
    texts = ["".join(rng.choice(list("abcd "), 80)) for _ in range(20)]
    model = model_of(spark, texts)
    shard = quality.Shard(model.select("level", "key", "value").toArrow(), None)
    vocab = np.array([ord(c) for c in "abcd "] + [quality.OUTSIDE], np.uint64)
    for history in ("abc", "  a", "ddd", "xyz"):
        head = np.uint64(0)
        for c in history:
            head = head << np.uint64(16) | np.uint64(ord(c))
        total = np.exp(shard.log_probability(np.sort(head << np.uint64(16) | vocab))).sum()
        assert total == pytest.approx(1.0, abs=1e-9)


def test_shards_add_up(spark, monkeypatch):
    rng = np.random.default_rng(11)
    texts = ["".join(rng.choice(list("abcd "), 80)) for _ in range(20)]
    docs, model = docs_of(spark, [*texts, *texts[:2], "", None, "zz"]), model_of(spark, texts)
    whole = {(r.doc_id, r.n_chars): r.log_p for r in quality.score(docs, model).collect()}
    monkeypatch.setattr(quality, "shards", lambda m, f=quality.shards: f(m, 120))
    parts = {(r.doc_id, r.n_chars): r.log_p for r in quality.score(docs, model).collect()}
    assert whole.keys() == parts.keys()
    assert all(parts[k] == pytest.approx(whole[k]) for k in whole)


def test_quality_keeps_clean_and_drops_junk(spark):
    sf = "/root/testdata/sf0.01"
    got = queries.op9_quality(spark, sf).join(table(spark, sf, "labels"), "doc_id")
    share = {(r.quality): r.k for r in got.groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("k")).collect()}
    assert share[1] >= 0.97
    assert share[0] <= 0.3


def word_run(rng, n=40):
    """A run of a fixed cycle of words that begin and end alike, so that four characters tell nothing of their order."""
    at = rng.integers(30)
    return [f"pre{chr(97 + (at + k) % 30 % 6)}{chr(97 + (at + k) % 30 // 6)}end" for k in range(n)]


def test_quality_sees_the_order_of_words(spark):
    rng = np.random.default_rng(12)
    good = [" ".join(word_run(rng)) for _ in range(60)]
    docs = docs_of(spark, [*good, " ".join(rng.permutation(word_run(rng)))])
    labels = spark.createDataFrame([(i, 1, 0) for i in range(60)], "doc_id long, quality int, toxic int")
    kept = {r.doc_id: r.kept for r in quality.classify(docs, labels).collect()}
    assert not kept[60]
    assert all(kept[i] for i in range(60))


def test_word_probabilities_sum_to_one(spark, monkeypatch):
    """Of all words after seen and unseen contexts, with entries that are sent and entries that join by shuffle."""
    from corrjoin.llm import wordlm

    rng = np.random.default_rng(13)
    texts = [" ".join(rng.choice(list("abcd"), 30)) for _ in range(20)]
    trusted = docs_of(spark, texts)
    for often in (200_000, 5):
        monkeypatch.setattr(wordlm, "OFTEN", often)
        monkeypatch.setattr(wordlm, "fold", lambda: F.lit(0))
        model = wordlm.WordModel(trusted)
        for head in ("a b", "x a", "x y"):
            tails = [*"abcd", "unseen"]
            whole = {r.key: r.word_log_p for r in model.score(docs_of(spark, [f"{head} {t}" for t in tails])).collect()}
            (part,) = [r.word_log_p for r in model.score(docs_of(spark, [head])).collect()]
            assert sum(math.exp(v - part) for v in whole.values()) == pytest.approx(1.0, abs=1e-9)


def test_quality_on_odd_input(spark, odd, none):
    labels = spark.createDataFrame([(3, 1, 0), (4, 1, 0), (9, 0, 1), (3, 1, None)], "doc_id long, quality int, toxic int")
    got = quality.classify(odd, labels).collect()
    assert len(got) == odd.count()
    by_id = {r.doc_id: r for r in got}
    assert by_id[1].perplexity is None and by_id[1].kept and by_id[2].kept
    assert all(r.kept for r in quality.classify(odd, labels.limit(0)).collect())
    assert quality.classify(none, labels).count() == 0


# ---- 10


def brute_lines(rows, least=linededup.MIN_WORDS):
    lines = {i: t.split("\n") for i, t in rows if t is not None}
    occurrences = defaultdict(list)
    for i in sorted(lines):
        for p, x in enumerate(lines[i]):
            occurrences[x].append((i, p))
    out = {}
    for i, own in lines.items():
        gone = set()
        for p, x in enumerate(own):
            for j, q in occurrences[x]:
                if (j, q) >= (i, p):
                    break
                n = 0
                while p + n < len(own) and q + n < len(lines[j]) and own[p + n] == lines[j][q + n]:
                    n += 1
                if sum(len(WORD.findall(y)) for y in own[p : p + n]) >= least:
                    gone.update(range(p, p + n))
        out[i] = sorted(gone)
    return out


def test_line_dedup_matches_brute_force(spark, sf):
    got = {r.doc_id: list(r.removed) for r in queries.op10_line_dedup(spark, sf).collect()}
    assert got == brute_lines(real(spark, sf))


@pytest.mark.parametrize("least", [1, 3, 7])
def test_line_dedup_on_random_sequences(spark, least):
    rng = np.random.default_rng(least)
    lines = ["", "a", "b c", "d e f", "g", "h i", "j k l m n"]
    texts = ["\n".join(rng.choice(lines, rng.integers(1, 14))) for _ in range(40)]
    got = {r.doc_id: (list(r.removed), r.clean_text) for r in linededup.dedup(docs_of(spark, texts), least).collect()}
    want = brute_lines(list(enumerate(texts)), least)
    assert {i: g[0] for i, g in got.items()} == want
    for i, t in enumerate(texts):
        assert got[i][1] == "\n".join(x for p, x in enumerate(t.split("\n")) if p not in set(want[i]))


def test_ranks_count_the_smaller_pairs(spark):
    rng = np.random.default_rng(5)
    pairs = sorted({(int(a), int(b)) for a, b in rng.integers(-4, 5, (60, 2))})
    counts = [int(n) for n in rng.integers(1, 9, len(pairs))]
    rows = spark.createDataFrame([(a, b, n) for (a, b), n in zip(pairs, counts)], "a long, b long, n long").repartition(5)
    got = {(r.a, r.b): r["rank"] for r in linededup.ranked(rows).collect()}
    assert got == {p: sum(counts[:k]) for k, p in enumerate(pairs)}
    assert linededup.ranked(rows.limit(0)).count() == 0


def test_intervals_are_suffixes_with_a_common_prefix(spark):
    rng = np.random.default_rng(6)
    texts = ["\n".join(rng.choice(["a", "b c", ""], rng.integers(1, 40))) for _ in range(40)]
    lines = [t.split("\n") for t in texts]
    by_name, by_run = defaultdict(set), defaultdict(set)
    for r in linededup.intervals(linededup.line_table(docs_of(spark, texts)), 6).collect():
        run = tuple(lines[r.doc_id][r.pos : r.pos + r.length])
        by_name[r.a, r.b, r.length].add(run)
        by_run[run].add((r.doc_id, r.pos))
    assert all(len(runs) == 1 for runs in by_name.values())
    for run, places in by_run.items():
        everywhere = {(i, p) for i, own in enumerate(lines) for p in range(len(own) - len(run) + 1) if tuple(own[p : p + len(run)]) == run}
        # A suffix that is alone with its run may go unnamed, copies may not.
        assert places == everywhere
    assert max(len(run) for run in by_run) >= 8


def test_line_dedup_on_odd_input(spark, odd, none):
    out = linededup.dedup(odd)
    assert out.columns == [*odd.columns, "clean_text", "n_lines", "removed"]
    got = {r.doc_id: r for r in out.collect()}
    assert out.count() == odd.count()
    assert got[1].clean_text is None and got[1].n_lines == 0
    assert got[2].clean_text == "" and got[2].n_lines == 1
    assert list(got[7].removed) == [1, 2] and got[7].clean_text == "other"
    assert list(got[6].removed) == []
    assert linededup.dedup(none).count() == 0
