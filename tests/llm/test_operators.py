"""Corpus operators against brute force on small fixtures, with the edge cases their docstrings define."""

from __future__ import annotations

import base64
import hashlib
import html as entities
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from margin_engine.llm import bpe, chat, fingerprint, html, linedup, mixing, neardup, quality, rules, toxicity
from margin_engine.llm import textkit as tk
from margin_engine.llm.components import components
from margin_engine.llm.shared import table

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(n, seed, vocab=400):
    rng = random.Random(seed)
    return " ".join(f"w{rng.randrange(vocab)}" for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empties, one word, white space only, repeated rows, copies, near copies, a very long text, ties."""
    base, long = words(120, 1), words(30_000, 2, 5000)
    near = base.replace("w1 ", "x1 ")
    lines = "\n".join(words(30, s) for s in (3, 4))
    texts = [None, "", "one", " \t\n ", base, base, near, long, lines, "intro line\n" + lines + "\nend", "Ünï cödé ß 日本 x y z", "dup dup dup dup dup dup dup dup dup dup dup", base.upper()]
    rows = [(i, t, "en", None if i % 4 == 3 else f"s{i % 3}", len(t or "")) for i, t in enumerate(texts)]
    rows += [rows[4], (None, base, "en", "s0", 1), (None, None, None, None, None)]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def clashing(odd):
    """The same rows with columns that bear the names the operators use inside."""
    names = ["row", "bucket", "ghost", "copies", "size", "target", "mx_copies", "mx_id", "ld_gone", "ld_id", "gone", "mark", "nd_gone", "component", "node", "kept", "score", "n", "id", "a", "b", "h", "item"]
    return odd.select("*", *[F.lit("x").alias(n) for n in names])


def docs_of(spark, sf):
    return {r.doc_id: r.text for r in table(spark, sf, "documents").select("doc_id", "text").collect()}


# ---- text statistics


def test_shingles_equal_sets():
    texts = ["a b c d e a b c d", "", "x", "Same Same same", words(50, 1)]
    raw, offs = tk.buffers(pa.array(texts))
    w = tk.Words(tk.lowered(raw), offs, tk.separators())
    h, bounds = tk.shingles(w, 4)
    want = [len({tuple(t.lower().split()[i : i + 4]) for i in range(max(1, len(t.split()) - 3))}) if t.split() else 0 for t in texts]
    assert np.diff(bounds).tolist() == want


def parity_words(levels=10):
    """Two different words whose polynomial hashes modulo a power of two are equal for any odd base."""
    a = "a"
    for _ in range(levels):
        a += a.translate(str.maketrans("ab", "ba"))
    return a, a.translate(str.maketrans("ab", "ba"))


def test_words_that_fool_polynomial_hashes(spark):
    p, q = parity_words()
    for x, y in ((p, q), (p * 4, q * 4), ("x" * 8, "x" * 8 + "\0"), ("ab", "ba")):
        raw, offs = tk.buffers(pa.array([x, y, x]))
        h = tk.span_hashes(raw, offs[:-1], offs[1:])
        assert h[0] != h[1] and h[0] == h[2]
    df = spark.createDataFrame([(1, p), (2, q), (3, f"{p}\n{q}\n{p}")], "doc_id bigint, text string")
    assert {r.doc_id: r.component_id for r in neardup.near_duplicates(df, 4).collect()} == {1: 1, 2: 2, 3: 3}
    assert {r.doc_id: r.n_dup_lines for r in rules.judged(df, None, ["doc_id"]).collect()} == {1: 0, 2: 0, 3: 1}


def test_slices_cover_all_documents():
    raw, offs = tk.buffers(pa.array(["a" * 50, None, "b" * 500, "", "c"]))
    got = [(a, b) for a, b, *_ in tk.slices(raw, offs, 100)]
    assert got[0][0] == 0 and got[-1][1] == 5 and all(x[1] == y[0] for x, y in zip(got, got[1:]))


# ---- 1 mixing


def test_mix_targets_and_copies(spark, sf, odd):
    for df in (table(spark, sf, "documents"), odd):
        rows = mixing.mix(df).collect()
        size, target, taken = Counter(), {}, Counter()
        for r in rows:
            size[r.source] += r.size
            taken[r.source] += r.taken
            target[r.source] = r.target
            assert r.taken == r.copies * r.size and 0 <= r.taken <= 3 * r.size
        total = sum(size.values())
        weight = {s: i % 3 + 1 for i, s in enumerate(sorted(size, key=lambda s: (s is None, s or "")))}
        capped: set = set()
        while True:
            rate = (total - sum(3 * size[s] for s in capped)) / max(1, sum(weight[s] for s in weight if s not in capped))
            more = {s for s in weight if s not in capped and rate * weight[s] > 3 * size[s]}
            if not more:
                break
            capped |= more
        for s in size:
            assert target[s] == pytest.approx(3 * size[s] if s in capped else rate * weight[s])
        biggest = Counter()
        for r in rows:
            biggest[r.source] = max(biggest[r.source], r.size)
        assert len(rows) == df.count() and all(abs(taken[s] - target[s]) <= biggest[s] + 1e-6 for s in size)


def test_mix_repeats_and_is_unbiased(spark):
    df = spark.createDataFrame([(i, words(10, i), "en", "a" if i < 60 else "b", 0) for i in range(180)], DOCS)
    one = [tuple(r) for r in mixing.mix(df).orderBy("doc_id").collect()]
    assert one == [tuple(r) for r in mixing.mix(df.repartition(5)).orderBy("doc_id").collect()]
    mean = sum(mixing.mix(df, seed=s).where("doc_id = 0").first().copies for s in range(6)) / 6
    assert 0 <= mean <= 3


def test_mix_of_repeated_rows_and_clashing_columns(spark, clashing):
    rows = [(1, words(9, 1), "en", "a", 0)] * 5000 + [(i, words(10, i), "en", "b", 0) for i in range(2, 400)]
    df = spark.createDataFrame(rows, DOCS)
    got = mixing.mix(df).collect()
    for source in "ab":
        mine = [r for r in got if r.source == source]
        assert abs(sum(r.taken for r in mine) - mine[0].target) <= 10
    assert len(got) == len(rows)
    made = Counter(r.source for r in mixing.mixed(df).select("source").collect())
    want = Counter()
    for r in got:
        want[r.source] += r.copies
    assert made["b"] == want["b"] and abs(made["a"] - want["a"]) < 250
    assert mixing.mix(clashing).count() == clashing.count() and mixing.mixed(clashing).columns == clashing.columns


def test_mix_without_rows_or_words(spark):
    empty = spark.createDataFrame([], DOCS)
    assert mixing.mix(empty).count() == 0
    blank = spark.createDataFrame([(1, "", "en", "a", 0), (2, None, "en", None, 0)], DOCS)
    assert {(r.size, r.target, r.taken) for r in mixing.mix(blank).collect()} == {(0, 0.0, 0)}


# ---- 2 fingerprints


def test_fingerprints_of_edited_texts(spark, sf, odd):
    for df in (table(spark, sf, "documents"), odd.where("doc_id is not null").dropDuplicates(["doc_id"])):
        d = {r.doc_id: r.text or "" for r in df.select("doc_id", "text").collect()}
        got = {r.doc_id: r for r in fingerprint.fingerprints(df).collect()}
        ids = sorted(d)
        by_text = defaultdict(set)
        for i, doc in enumerate(ids):
            t, nxt = d[doc], d[ids[(i + 1) % len(ids)]]
            k = len(t) // 2
            edited = t[: len(t) - k] + nxt[:k]
            r = got[doc]
            assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
            assert 0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1
            by_text[t].add(r.fingerprint)
            by_text[edited].add(r.edited_fingerprint)
        assert all(len(v) == 1 for v in by_text.values())


def test_containment_follows_the_truth(spark):
    a, b = words(4000, 5, 10**6), words(400, 6, 10**6)
    df = spark.createDataFrame([(a, " ".join(a.split()[:400])), (a, b), (a, a), ("", ""), (a, ""), (None, None)], "x string, y string")
    s = lambda c: fingerprint.sketch(F.coalesce(c, F.lit("")))
    got = [r[0] for r in df.select(fingerprint.containment(s(F.col("x")), s(F.col("y")))).collect()]
    assert got[0] > 0.95 and got[1] < 0.05 and got[2:] == [1.0, 1.0, 0.0, 1.0]


def exact_containment(a, b):
    x, y = ({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := [v for v in re.split(r"[\x20\x09-\x0D]+", t.lower()) if v]) else set() for t in (a, b))
    return len(x & y) / min(len(x), len(y)) if x and y else float(x == y), min(len(x), len(y)), len(x)


def test_likeness_follows_exact_containment(spark):
    sf = "/root/testdata/sf0.01"
    d = docs_of(spark, sf)
    ids, off = sorted(d), []
    for r in fingerprint.op2_fingerprints(spark, sf).collect():
        t, nxt = d[r.doc_id] or "", d[ids[(ids.index(r.doc_id) + 1) % len(ids)]] or ""
        k = len(t) // 2
        assert int(r.fingerprint.split(":")[0]) == exact_containment(t, t)[2]
        for got, other in ((r.near_edited, t[: len(t) - k] + nxt[:k]), (r.near_next, nxt)):
            true, n, _ = exact_containment(t, other)
            off.append((got - true, n))
            assert abs(got - true) <= 5 * np.sqrt(max(true * (1 - true), 1 / n) * 4 / n) if n >= 40 else True
    assert abs(np.mean([e for e, n in off if n >= 40])) < 0.01 and np.mean([abs(e) for e, n in off if n >= 400]) < 0.05


def test_sketches_merge_and_keep_a_fixed_share(spark):
    a, b = words(3000, 11, 10**6), words(3000, 12, 10**6)
    s = lambda c: fingerprint.sketch(F.lit(c))
    r = spark.range(1).select(s(a).alias("a"), s(b).alias("b"), fingerprint.merged(s(a), s(b)).alias("m"), s("one two").alias("c")).first()
    assert r.m == sorted({*r.a.hashes, *r.b.hashes}) and abs(len(r.a.hashes) / r.a.n - 0.25) < 0.05 and r.c.n == 1


def test_fingerprints_edges(spark, odd, clashing):
    got = fingerprint.fingerprints(clashing)
    assert got.columns == fingerprint.fingerprints(odd).columns and got.count() == odd.count()
    assert fingerprint.fingerprints(odd).count() == odd.count()
    assert fingerprint.fingerprints(odd.where("false")).count() == 0
    one = fingerprint.fingerprints(spark.createDataFrame([(7, "a b")], "doc_id bigint, text string")).first()
    assert one.near_next == 1.0


# ---- 3 html


def page(body):
    return html.Page(body).main(set())


@pytest.mark.parametrize(
    ("source", "want"),
    [
        ("<article><h1>T</h1><p>a <b>b<br>c<p>d &amp; &eacute;&#33;</article>", "T\na b c\nd & é!"),
        ("<nav>m</nav><header>h</header><main><p>x</p><aside>s</aside><form>f</form></main><footer>z</footer>", "x"),
        ('<body><div class="cookie-notice">c</div><p>one</p><div id="comments"><p>no</p></div><script>var a="</p>";</script>two</body>', "one\ntwo"),
        ("<article><ul><li>a<li>b</ul><!-- <p>no</p> --><style>p{}</style>t  \n u</article>", "a\nb\nt u"),
        ("<p>1 < 2 and 3 > 2", "1 < 2 and 3 > 2"),
        ('<article><p>x</p><div hidden>h</div><div style="display:none">n</div></article><article class="comment"><p>c</p></article>', "x"),
        ("<article><header><h1>T</h1></header><p>x<table><tr><td>a<td>b</table></article>", "T\nx\na\nb"),
        ("", ""),
        ("<<<>>><a", "<<<>>><a"),
    ],
)
def test_main_text(source, want):
    assert page(source) == want


def test_pages_nested_very_deep():
    deep = html.Page("<div>" * 5000 + "x")
    assert deep.main(set()) == "x" and len(deep.candidates()) == 5000


def test_templates_are_deleted_and_articles_kept(spark):
    rows = [(i, f"https://www.h.example/{i}", f"<body><div>Same banner here</div><article><p>text {i}</p><p>shared passage</p><div><p>Subscribe now</p></div></article></body>") for i in range(12)]
    rows += [(20, None, None), (21, "::", "<p>alone</p>"), (0, rows[0][1], rows[0][2])]
    rows += [(30 + i, f"https://few.example/{i}", "<body><div>Same banner here</div><p>own</p></body>") for i in range(2)]
    # a hot host: plain furniture with other words on each page, on some sections only; names inside an article mean nothing
    hot = '<body><div id="x">Buy {0} now</div>{2}<article><h1>T{0}</h1><section class="share-price">price {0}</section><div id="menu">soup {0}</div></article><div class="z"><i>end {0}</i></div></body>'
    rows += [(100 + i, f"https://hot.example/{i}", hot.format(i, i, f"<div><p>section {i % 50}</p></div>" if i < 300 else "")) for i in range(2000)]
    rows += [(3000, "https://hot.example/long", "<body><article>" + "<p>long page text</p>" * 20_000 + "</article><div class='z'><i>end</i></div></body>")]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("host", F.lit("clash")).withColumn("templates", F.lit(1))
    got = sorted((r.page_id, r.text, r.n_chars) for r in html.main_text(df).collect())
    assert (3, "text 3\nshared passage", 21) in got and (20, "", 0) in got and (21, "alone", 5) in got and (30, "Same banner here\nown", 20) in got
    assert len(got) == len(rows) and html.main_text(df.where("false")).count() == 0
    text = {i: t for i, t, _ in got}
    assert all(text[100 + i] == f"T{i}\nprice {i}\nsoup {i}" for i in range(2000)) and text[3000] == "\n".join(["long page text"] * 20_000)


def article_of(source):
    """What the generator of the given pages put into the article, by other means than the parser's."""
    body = re.search(r"<article>(.*)</article>", source, re.S)[1]
    blocks = re.split(r"</?(?:p|h1)>", body)
    plain = [" ".join(re.sub(r"<br>", " ", re.sub(r"</?b>", "", x)).split()) for x in blocks]
    return "\n".join(entities.unescape(x) for x in plain if x)


def test_all_given_pages_and_what_counting_does(spark, monkeypatch):
    pages = table(spark, "/root/testdata/sf0.1", "pages")
    source = {r.page_id: r.html for r in pages.collect()}
    got = {r.page_id: r.text for r in html.main_text(pages).collect()}
    assert got == {i: article_of(h) for i, h in source.items()}
    monkeypatch.setattr(html.Page, "candidates", lambda self: set())  # nothing is counted
    without = {r.page_id: r.text for r in html.main_text(pages).collect()}
    assert sum(without[i] != got[i] for i in got) > 0.9 * len(got)


# ---- 4 near duplicates


def brute_components(d, width):
    sets = {}
    for i, t in d.items():
        w = WORD.findall((t or "").translate(LOWER))
        sets[i] = {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())
    parent = {i: i for i in d}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(d)
    for x, i in enumerate(ids):
        for j in ids[:x]:
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 80 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}, {i: len(s) for i, s in sets.items()}


def test_near_duplicates_equal_brute_force(spark, sf):
    d = docs_of(spark, sf)
    for width in (4, 5):
        comp, size = brute_components(d, width)
        got = neardup.near_duplicates(table(spark, sf, "documents"), width).collect()
        assert {r.doc_id: (r.component_id, r.n_shingles, r.kept) for r in got} == {i: (comp[i], size[i], comp[i] == i) for i in d}


def test_near_duplicate_chain_and_hot_group(spark):
    base = [f"t{i}" for i in range(200)]
    rows, rng = [], random.Random(1)
    for i in range(60):  # a large group of near copies with distinct texts
        w = list(base)
        for _ in range(3):
            w[rng.randrange(200)] = f"n{i}_{rng.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    for i in range(6):  # a chain: neighbours are alike, ends are not
        rows.append((100 + i, " ".join(f"c{k}" for k in range(12 * i, 12 * i + 160))))
    comp, _ = brute_components(dict(rows), 4)
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), 4).collect()
    assert {r.doc_id: r.component_id for r in got} == comp


def test_near_duplicate_edges(spark, odd, clashing):
    got = neardup.near_duplicates(odd, 4).collect()
    assert len(got) == odd.count()
    by = defaultdict(set)
    for r in got:
        by[r.doc_id].add((r.component_id, r.kept))
    assert by[0] == {(0, True)} and by[3] == {(3, True)} and by[5] == {(4, False)} and by[12] == {(4, False)} and by[None] == {(None, True)}
    kept = neardup.one_of_each(clashing)
    assert kept.columns == clashing.columns and {r.doc_id for r in kept.collect()} >= {0, 4, None} and 5 not in {r.doc_id for r in kept.collect()}
    assert neardup.near_duplicates(odd.where("false"), 4).count() == 0


def test_components(spark):
    edges = [(1, 2), (2, 3), (9, 8), (8, 7), (7, 3), (20, 21), (5, 5)]
    got = {tuple(r) for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {(i, 1) for i in (1, 2, 3, 7, 8, 9)} | {(20, 20), (21, 20)}


# ---- 5 quality


def test_site_quality_shrinks_sparse_sites(spark, sf):
    rows = [(i, "h1" if i < 200 else f"x{i}", "p", 0.9 if i % 2 else 0.8) for i in range(200)] + [(300 + i, "bad", "p", 0.1) for i in range(100)] + [(900, "lone", "p", 0.1), (901, None, None, 0.5)]
    left_out = lambda h, own: quality._shrunk("s", "n", F.lit(4.0), F.lit(0.5), F.lit(own))
    lone = spark.createDataFrame([(0.9, 1)], "s double, n bigint").select(left_out("", 0.9)).first()[0]
    assert lone == pytest.approx(0.5)  # a lone document has no evidence but the prior
    host, path = quality.from_url(F.col("u"))
    urls = spark.createDataFrame([("https://WWW.a.example/en/1?x=2",), ("http://b.example/x",), ("::",), (None,)], "u string").select(host, path).collect()
    assert [tuple(r) for r in urls] == [("a.example", "en"), ("b.example", ""), ("", ""), ("", "")]
    q = {r.host: r for r in quality.posteriors(spark.createDataFrame(rows, "doc_id bigint, host string, path string, own double")).collect()}
    assert q["bad"].host_quality < 0.2 < q["lone"].host_quality < q["lone"].global_quality and q["h1"].host_quality > 0.8 and None in q


def test_site_quality_held_out(spark):
    docs, labels = table(spark, "/root/testdata/sf0.01", "documents"), {r.doc_id: r.quality for r in table(spark, "/root/testdata/sf0.01", "labels").collect()}
    got = quality.op5_site_quality(spark, "/root/testdata/sf0.01").collect()
    held = [(r.kept, labels[r.doc_id]) for r in got if r.doc_id in labels and zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert len(got) == docs.count() and np.mean([k == bool(y) for k, y in held]) > 0.95


def test_site_quality_edges(spark, odd):
    docs = odd.select("doc_id", "text", F.col("source").alias("host"), F.col("lang").alias("path"))
    labels = spark.createDataFrame([], "doc_id bigint, quality int")
    assert quality.site_scores(docs, labels).count() == odd.count() and quality.site_scores(docs.where("false"), labels).count() == 0


def test_only_sizes_and_parity_discard_pairs(spark):
    odd = {name: 0 for name in neardup.ODD}
    one = F.struct(F.lit(1).alias("id"), F.lit(100).alias("n"), F.lit(0).cast("bigint").alias("bits_a"), F.lit(0).cast("bigint").alias("bits_b"), *[F.lit(v).cast("bigint").alias(c) for c, v in odd.items()])
    df = spark.range(1).select(one.alias("a"), one.withField("bits_a", F.lit(-1).cast("bigint")).alias("b"), one.withField("n", F.lit(70)).alias("c"))
    assert tuple(df.select(neardup._alike("a", "b"), neardup._alike("a", "c")).first()) == (True, False)


# ---- 6 chat


def test_quotes_are_linked_and_ordered(spark):
    rows = [
        (1, 0, "user", "First question about sorting\nsecond line here"), (1, 1, "assistant", "An answer about sorting methods"), (1, 2, "user", "Unrelated remark"),
        (1, 3, "user", "> An answer about SORTING methods.\n>> First question about sorting\nI disagree"), (1, 4, "user", "> i disagree\n> Unrelated remark\nShort quotes"),
        (1, 5, "assistant", ">I disagree with nothing said\nNo such original"), (2, 0, "user", "> An answer about sorting methods\nother conversation"),
        (3, 0, None, None), (None, 1, "user", "> x"), (3, 1, "user", ""), (1, 3, "user", "> An answer about SORTING methods.\n>> First question about sorting\nI disagree"),
    ]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("lines", F.lit(1)).withColumn("root", F.lit(1))
    got = chat.threads(df).collect()
    at = {(r.conv_id, r.turn): r for r in got}
    assert len(got) == len(rows)
    assert at[1, 3].answers == 1 and at[1, 3].body == "I disagree" and at[1, 3].n_quoted == 2 and at[1, 3].root == 1
    assert at[1, 4].answers == 3 and at[1, 4].root == 1 and at[1, 4].depth == 2 and at[1, 5].answers is None and at[2, 0].answers is None
    order = [r.turn for r in sorted((r for r in got if r.conv_id == 1), key=lambda r: r.order_key)]
    assert order == [0, 1, 3, 3, 4, 2, 5]
    assert at[3, 0].body == "" and at[1, 0].chat.startswith("<|user|>\nFirst") and chat.threads(df.where("false")).count() == 0


def test_turns_of_any_size_and_sign(spark):
    turns = [-(1 << 62), -5, 0, 7, 1000000000005, 1000000000009, (1 << 63) - 1]
    df = spark.createDataFrame([(1, t, "user", f"turn number {t} says this" if t < 10**12 else f"> turn number -5 says this\n{t} " + "long " * 40_000) for t in turns], "conv_id bigint, turn bigint, role string, text string")
    got = {r.turn: r for r in chat.threads(df).collect()}
    assert len({r.order_key for r in got.values()}) == len(turns) and [r.turn for r in sorted(got.values(), key=lambda r: r.order_key)] == [-(1 << 62), -5, *turns[4:], 0, 7]
    assert all(got[t].answers == -5 for t in turns[4:])


def test_quotes_link_as_passages_and_short_messages(spark):
    long = "We should keep the index sorted. That makes every lookup a binary search.\nInserts cost more, though."
    rows = [
        (1, 0, "user", "Shall we sort?\n\nThanks in advance"), (1, 1, "assistant", long), (1, 2, "user", "Why?"), (1, 3, "assistant", "ok, so"), (1, 4, "user", "今日は雨です。"), (1, 5, "user", "???"),
        (1, 6, "user", "> We should keep the index\n> sorted. That makes every\n> lookup a binary search. Inserts cost\n> more, though.\nfully wrapped anew"),
        (1, 7, "user", "> lookups aside: That makes\n> every lookup a binary search.\n> Inserts cost more,\n> though.\nsentences, wrapped anew"),
        (1, 8, "user", "> Why?\nBecause."), (1, 9, "user", "> ok, so\nso what"), (1, 10, "user", "> 今日は\n> 雨です。\nnein"), (1, 11, "user", "> ???\n!"),
        (1, 12, "user", "A passage of mine\nThanks in advance\nthat has a generic line"), (1, 13, "user", "> A passage of mine\n> Thanks in advance\n> that has a generic line\nyes"),
        (1, 14, "user", "Why? No."), (1, 15, "user", "> nothing that was said\n> no.\nalone"), (1, 16, "user", "Hm. Oh.\nand a longer end of it"), (1, 17, "user", "> Hm.\n> Oh.\nshort parts of one passage"),
    ]
    got = {r.turn: r.answers for r in chat.threads(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")).collect()}
    assert {t: got[t] for t in range(6, 18)} == {6: 1, 7: 1, 8: 2, 9: 3, 10: 4, 11: 5, 12: None, 13: 12, 14: None, 15: None, 16: None, 17: 16}


# ---- 7 line dedup


def brute_lines(d, least=1):
    """Each text without the later copies of all maximal repeated runs of ``least`` lines or more."""
    seqs = {k: (t or "").split("\n") for k, t in d.items()}
    full = {k: [(j, l) for j, l in enumerate(s) if WORD.search(l)] for k, s in seqs.items()}
    where = defaultdict(list)
    for k in sorted(full):
        for i, (_, l) in enumerate(full[k]):
            where[l].append((k, i))
    out = {}
    for k, s in full.items():
        gone = set()
        for i, (_, l) in enumerate(s):
            best = 0
            for k2, i2 in where[l]:
                if (k2, i2) >= (k, i):
                    break
                m = 0
                while i + m < len(s) and i2 + m < len(full[k2]) and s[i + m][1] == full[k2][i2 + m][1]:
                    m += 1
                best = max(best, m)
            if best >= least:
                gone.update(x[0] for x in s[i : i + best])
        out[k] = "\n".join(l for j, l in enumerate(seqs[k]) if j not in gone)
    return out


def brute_runs(d):
    """{(key, place): lines}: the maximal runs that stand at some other place too."""
    full = {k: [l for l in (t or "").split("\n") if WORD.search(l)] for k, t in d.items()}
    where = defaultdict(list)
    for k, s in full.items():
        for i, l in enumerate(s):
            where[l].append((k, i))
    out = {}
    for k, s in full.items():
        reach = 0
        for i, l in enumerate(s):
            best = 0
            for k2, i2 in where[l]:
                m = 0
                while (k2, i2) != (k, i) and i + m < len(s) and i2 + m < len(full[k2]) and s[i + m] == full[k2][i2 + m]:
                    m += 1
                best = max(best, m)
            if best and i + best > reach:
                out[k, i], reach = best, i + best
    return out


def runs_and_array(df):
    """The maximal runs by (doc_id, place), and the sorted array as (rank, d, doc_id, place, up)."""
    numbered = linedup.line_ids(df)
    doc = {r.d: r.doc_id for r in numbered.select("d", "doc_id").collect()}
    array = linedup.suffix_array(numbered)
    runs = {(doc[r.d], r.place): r.lines for r in linedup.repeated_runs(array).collect()}
    rows = sorted((r.rank, r.d, r.place, r.up) for r in array.collect())
    return runs, [(rank, d, doc[d], place, up) for rank, d, place, up in rows]


def test_line_dedup_equals_brute_force(spark):
    sf = "/root/testdata/sf0.01"
    d = docs_of(spark, sf)
    docs = table(spark, sf, "documents").select("doc_id", "text")
    got = linedup.dedup_lines(docs).collect()
    assert {r.doc_id: r.text for r in got} == brute_lines(d)
    runs, _ = runs_and_array(docs)
    assert runs == brute_runs(d) and max(runs.values()) == max(r.longest_run for r in got)


@pytest.mark.parametrize("least", [1, 2, 3, 5])
def test_line_runs_of_any_length(spark, least):
    rng = random.Random(2)
    pool = [" ".join(f"{c}{k}" for k in range(n)) for c, n in zip("abcdefgh", (1, 2, 3, 5, 9, 20, 60, 1))]
    rows = {i: "\n".join(rng.choice([*pool, "", f"own {i} {rng.random()}"]) for _ in range(rng.randint(0, 80))) for i in range(25)}
    rows |= {40 + i: "\n".join(["same"] * (37 + i)) for i in range(3)} | {50: rows[3], 51: rows[3] + "\nmore"}
    df = spark.createDataFrame(list(rows.items()), "doc_id bigint, text string")
    got = {r.doc_id: r.text for r in linedup.dedup_lines(df, least).collect()}
    assert got == brute_lines(rows, least)
    if least == 1:
        runs, array = runs_and_array(df)
        assert runs == brute_runs(rows)
        lines = {k: [l for l in t.split("\n") if WORD.search(l)] for k, t in rows.items()}
        for (_, _, w, i, _), (_, _, v, j, up) in zip(array, array[1:]):  # neighbours share what ``up`` says, and no more
            a, b = lines[w][i:], lines[v][j:]
            assert a[:up] == b[:up] and (a[up : up + 1] != b[up : up + 1] or up == min(len(a), len(b)))


def test_line_dedup_edges(spark, odd, clashing):
    got = linedup.dedup_lines(clashing)
    assert got.columns == [*clashing.columns, "n_lines_removed", "longest_run"] and got.count() == clashing.count()
    at = {r.doc_id: r for r in got.collect()}
    assert at[9].text == "intro line\nend" and at[0].text is None and at[8].n_lines_removed == 0 and at[8].longest_run == 2
    assert linedup.dedup_lines(odd.where("false")).count() == 0


# ---- 8 toxicity


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    labels = {r.doc_id: r.toxic for r in table(spark, sf, "labels").collect()}
    got = toxicity.op8_toxicity(spark, sf).collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    held = [(r.score, labels[r.doc_id]) for r in got if r.held_out and r.doc_id in labels]
    p, q = [s for s, y in held if y], [s for s, y in held if not y]
    assert np.mean([s >= 0.5 for s in p]) > 0.75 and np.mean([s >= 0.5 for s in q]) < 0.01


def test_toxicity_edges(spark, odd):
    labels = spark.createDataFrame([(4, 1), (None, 1), (5, None)], "doc_id bigint, toxic int")
    model = toxicity.train(odd, labels)
    got = toxicity.scored(odd, model, ["doc_id"]).collect()
    assert len(got) == odd.count() and all(r.score < 0.5 for r in got if r.doc_id in (0, 1, 3))
    assert toxicity.scored(odd.where("false"), model, ["doc_id"]).count() == 0
    clash = odd.select("*", *[F.lit("x").alias(c) for c in ("score", "f", "y", "place", "weight", "toxic")])
    again = toxicity.scored(clash, toxicity.train(clash, labels), ["doc_id"]).collect()
    assert sorted((r.doc_id or -1, r.score) for r in again) == sorted((r.doc_id or -1, r.score) for r in got)


# ---- 9 rules


def brute_base(t):
    w = WORD.findall(t or "")
    c = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
    covered = {p for k in range(len(w) - 4) if c[tuple(w[k : k + 5])] >= 2 for p in range(k, k + 5)}
    seen, dup = set(), 0
    for line in (t or "").split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    failed = len(w) < 10 or 100 * len(covered) > 20 * len(w)
    return len(w), sum(map(len, w)), sum(ch in "#*$%&|<>" for ch in t or ""), dup, len(covered), failed


def test_rules_base_counts(spark, sf, odd):
    for df in (table(spark, sf, "documents"), odd):
        texts = defaultdict(set)
        for r in df.select("doc_id", "text").collect():
            texts[r.doc_id].add(brute_base(r.text))
        for r in rules.judged(df, None, ["doc_id"]).collect():
            got = (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed)
            assert got in texts[r.doc_id] and r.kept == (not r.base_failed)


def test_trees_are_monotone_and_learn():
    rng = np.random.default_rng(0)
    x = rng.random((600, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 2] > 0.9)).astype(float)
    t = rules.boost(x, y, [1, -1, 0], rounds=40)
    grid = np.linspace(0, 1, 50)
    for f, sign in ((0, 1), (1, -1)):
        for base in rng.random((10, 3)):
            probe = np.repeat(base[None], 50, 0)
            probe[:, f] = grid
            assert (sign * np.diff(t.margin(probe)) >= -1e-12).all()
    assert ((t.margin(x) > 0) == y).mean() > 0.85


def test_rules_keep_good_documents(spark, clashing):
    sf = "/root/testdata/sf0.01"
    labels = {r.doc_id: r.quality for r in table(spark, sf, "labels").collect()}
    got = rules.op9_quality_rules(spark, sf).collect()
    held = [r for r in got if r.doc_id in labels and zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert np.mean([r.kept for r in held if labels[r.doc_id]]) > 0.95 and np.mean([r.kept for r in held if not labels[r.doc_id]]) < 0.2
    kept = rules.filter_documents(clashing, spark.createDataFrame([], "doc_id bigint, quality int"))
    assert kept.columns == clashing.columns and {r.doc_id for r in kept.collect()} >= {4, 7} and 0 not in {r.doc_id for r in kept.collect()}


# ---- 10 byte-level BPE


@pytest.fixture(scope="module")
def tokenizer():
    from margin_engine import _tokenizer_assets as p
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(p.path("byte_bpe_50k.tiktoken"), "rb"))}
    return p, tiktoken.Encoding("own", pat_str=p.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_equals_the_library(spark, sf, odd, tokenizer):
    p, enc = tokenizer
    long = spark.createDataFrame([(77, "ab " * 40_000 + "x" * 3000 + " \n" * 700 + "日本" * 9000)], "doc_id bigint, text string")
    clash = odd.withColumns({n: F.lit("x") for n in ("row", "begin", "chunk", "starts", "c", "n_tokens")})
    for df in (table(spark, sf, "documents").select("doc_id", "text"), odd.select("doc_id", "text"), long, clash):
        want = Counter()
        for r in df.collect():
            ids = enc.encode_ordinary(r.text or "")
            want[r.doc_id, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()] += 1
        got = Counter(tuple(r) for r in bpe.encoded(df, p.path("byte_bpe_50k.tiktoken"), p.PATTERN).collect())
        assert got == want
    assert bpe.encoded(odd.where("false"), p.path("byte_bpe_50k.tiktoken"), p.PATTERN).count() == 0


def test_merges_equal_the_library(tokenizer):
    p, enc = tokenizer
    c, rng = bpe.codec(p.path("byte_bpe_50k.tiktoken"), p.PATTERN), random.Random(4)
    for n in range(3000):
        piece = "".join(rng.choice("aehinorst éß日𝒳!=-0 ") for _ in range(rng.randint(1, 40 if n % 100 else 3000)))
        assert c.merge(piece.encode()) == enc._encode_single_piece(piece.encode())
    many = [f"w{i}" for i in range(bpe.REMEMBERED + 5)]
    assert [c[w][1] for w in many[-3:] + many[:2]] == [" ".join(map(str, enc.encode_ordinary(w))) for w in many[-3:] + many[:2]] and len(c) <= bpe.REMEMBERED


def test_chunks_stitch_anywhere(tokenizer):
    p, enc = tokenizer
    c, rng = bpe.codec(p.path("byte_bpe_50k.tiktoken"), p.PATTERN), random.Random(3)
    chunk, overlap = bpe.CHUNK, bpe.OVERLAP
    try:
        bpe.CHUNK, bpe.OVERLAP = 40, 16
        for n in range(400):
            t = "".join(rng.choice("ab cd  \n\t'sé 12٣ ß!?\x1c\x85 ​𝒳日 " if n % 3 else "aaa b") for _ in range(rng.randint(57, 300)))
            chunks = [(b, t[b : b + 56], c.starts(t[b : b + 56])) for b in range(0, len(t) - 16, 40)]
            assert [int(i) for _, decimals, _ in bpe.stitch(c, chunks) for i in decimals.split()] == enc.encode_ordinary(t)
    finally:
        bpe.CHUNK, bpe.OVERLAP = chunk, overlap


# ---- pipeline


def test_pipeline_stage_by_stage(spark, sf):
    docs = table(spark, sf, "documents")
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        before = {(r.doc_id): r.text for r in docs.collect()} if "text" in docs.columns else {}
        out = stage(spark, docs, sf)
        if name == "byte_bpe":
            assert out.count() == docs.count()
            break
        assert out.columns == columns
        rows = out.collect()
        if name == "quality_rules":
            assert all(not brute_base(r.text)[-1] for r in rows)
        elif name == "line_dedup":
            want = {k: t for k, t in brute_lines(before).items() if WORD.search(t)}
            assert {r.doc_id: r.text for r in rows} == want and all(r.n_chars == len(r.text) for r in rows)
        elif name == "near_dedup":
            comp, _ = brute_components(before, 5)
            assert {r.doc_id for r in rows} == {i for i in before if comp[i] == i}
        else:
            assert {r.doc_id for r in rows} <= set(before) and max(Counter(r.doc_id for r in rows).values()) <= 3
        docs = spark.createDataFrame(rows, out.schema)


def test_pipeline_on_odd_rows(spark, clashing, tmp_path):
    docs = clashing
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.columns == clashing.columns, name
    assert docs.count() > 0
