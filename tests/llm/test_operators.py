"""The training-data operators on small tables: brute force, round trips, held-out accuracy, and awkward rows."""

import os
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from joinreservoir.llm import decontam, entries, html_consensus, langid, licenses, mixing, neardup, quality, sharding, tokens, toxicity

SF = "/root/testdata/sf0.001"
needs_tables = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")
LONG = "lorem ipsum dolor " * 30_000
AWKWARD = [(1, None), (2, ""), (3, " \n\t "), (4, "one"), (5, "a b c d e f"), (5, "a b c d e f"), (6, "A b C d e f"), (7, LONG), (8, "ünï" * 5), (None, "no id here at all"), (9, " x y <|endoftext|> it's 12½")]
CLASHES = ["id", "rep", "root", "key", "hub", "part", "size", "x", "y", "pid", "n", "path", "host", "score"]


def with_clashes(df):
    return df.withColumns({c: F.lit("clash") for c in CLASHES if c not in df.columns})


@pytest.fixture(scope="module")
def awkward(spark):
    df = spark.createDataFrame([(i, t, "en" if (i or 0) % 2 else None, None if i == 4 else f"src{i}") for i, t in AWKWARD], "doc_id long, text string, lang string, source string")
    return with_clashes(df)


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def by_row(df, *columns):
    return Counter(tuple(r[c] for c in columns) for r in df.collect())


def test_tokens_equal_the_library(spark, awkward):
    from joinreservoir import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    r = random.Random(3)
    bits = ["the", "'s", "'ll", "'x", " ", "  ", "\n", "\r\n", "é", "½", "!", "###", "<|endoftext|>", "日本", " ", "\x1c", "😀", "aaaa", "0123", "ing", "tion", "\x00"]
    texts = ["".join(r.choice(bits) for _ in range(r.randrange(50))) for _ in range(800)] + ["x" * 3000, " " * 3000]
    counter = tokens.TokenCounter(path)
    assert counter(texts).tolist() == [len(e.ids) for e in library.encode_batch(texts, add_special_tokens=False)]
    got = by_row(tokens.token_counts(awkward, path), "doc_id", "n_bytes", "n_tokens", "over_limit")
    want = Counter()
    for i, t in AWKWARD:
        n = len(library.encode(t or "", add_special_tokens=False).ids)
        want[i, len((t or "").encode()), n, n > 512] += 1
    assert got == want


def test_character_classes_are_the_librarys():
    from joinreservoir import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library, counter = Tokenizer.from_file(path), tokens.TokenCounter(path)
    texts = [f"a{chr(p)}b {chr(p)}{chr(p)}1" for p in [*range(0x3000), 0xFEFF, 0x1F600, 0x20000, 0xE0001]]
    assert counter(texts).tolist() == [len(e.ids) for e in library.encode_batch(texts, add_special_tokens=False)]


def test_prefix_scan_equals_a_plain_run():
    go, opens = tokens.pretoken_transducer()
    r = np.random.default_rng(1)
    s = r.integers(0, 8, 1000).astype(np.uint8)
    s[0] += 8
    state, out = 0, []
    for x in s.tolist():
        out.append(opens[x * 8 + state])
        state = go[x * 8 + state]
    assert tokens.scan(s, go, opens).tolist() == out


def test_main_text(spark):
    page = "<html><body class=x><nav><a href=/>Home</a></nav><div class='post p{0}'><h1>T &amp; t</h1><p>One&nbsp;two <b>three</b>four.<p>Last <a href=y>link</a><br>line {1}<script>var a='<p>no</p>'</script><div class=ad>Buy</div><section id=comments><p>nice</p></section></div><footer>f</footer>"
    rows = [(i, f"https://a.example/{i}", page.format(i, "word " * (20 + i))) for i in range(5)]
    rows += [(9, None, "<p>x</p>y"), (10, "https://a.example/", None), (11, "bad url", ""), (12, "https://b.example", "plain &lt;text&gt;"), (13, "https://a.example/z", "<div><p>a<p>b</div>")]
    got = {r["page_id"]: r for r in html_consensus.main_text(with_clashes(spark.createDataFrame(rows, "page_id long, url string, html string"))).collect()}
    for i in range(5):
        assert got[i]["text"] == "T & t One two threefour. Last link line " + " ".join(["word"] * (20 + i))
    assert [got[i]["text"] for i in (9, 10, 11, 12, 13)] == ["x y", "", "", "plain <text>", "a b"]
    assert all(r["n_chars"] == len(r["text"]) for r in got.values())


def test_host_votes_choose_the_path(spark):
    rows = [(f"https://h.example/{i}", f"<div class='body{i}'><p>{'text ' * 30}</p></div><div class=other><p>{'x ' * (200 if i == 0 else 2)}</p></div>") for i in range(4)]
    won = html_consensus.host_paths(spark.createDataFrame(rows, "url string, html string")).collect()
    assert [(r["host"], r["path"], r["votes"]) for r in won] == [("h.example", "/html/div.body#", 3)]


def test_deep_and_malformed_pages_take_linear_time():
    import time

    deep = "<div>" * 250 + "<p>" + "word " * 100 + "</p>" + "</div>" * 250 + "<div><p>short.</p></div>"
    assert html_consensus.extract(deep, None) == " ".join(["word"] * 100)
    for page in ("<div>" * 100_000 + "word " * 50, "<div><p>x</p></section></b>" * 30_000 + "word " * 50, "<article>" + "<div class='related-x'><p>text " * 20_000, "<ul><li><table><tr><td>" * 10_000 + "end"):
        start = time.process_time()
        assert html_consensus.extract(page, None)
        assert time.process_time() - start < 40


def test_parts_of_an_article_are_kept():
    page = "<nav>Menu</nav><article><div class='post-header'><h1>Title</h1></div><div class='related-work'><p>Earlier work.</p></div><div class='share'>Tweet</div><div class='related-posts'><a href=x>Other post</a></div><p>Text.</p><div class='comments'>Nice</div></article><div class='site-header'>Site</div>"
    assert html_consensus.extract(page, None) == "Title Earlier work. Text."
    two = "<div class='post1'><p>First part of it.</p></div><div class='post2'><p>Second part.</p></div><div class='promo'>Buy</div>"
    assert html_consensus.extract(two, "/html/div.post#") == "First part of it. Second part."


def test_pages_empty_repeated_and_tied(spark):
    schema = "page_id long, url string, html string"
    assert html_consensus.main_text(spark.createDataFrame([], schema)).count() == 0
    one = "<div class=a><p>alpha beta</p></div><div class=b><p>gamma</p></div>"
    other = "<div class=a><p>alpha</p></div><div class=b><p>gamma delt</p></div>"
    long = "<div class=a><p>" + "word " * 200_000 + "</p></div>"
    rows = [(1, "https://t.example/1", one), (1, "https://t.example/1", one), (2, "https://t.example/2", other), (2, "https://t.example/2", other), (3, None, long)]
    got = [(r["page_id"], r["text"]) for r in html_consensus.main_text(spark.createDataFrame(rows, schema)).collect()]
    # two votes and 10 characters for either path: the smaller one wins
    assert Counter(got) == Counter({(1, "alpha beta"): 2, (2, "alpha"): 2, (3, " ".join(["word"] * 200_000)): 1})


@needs_tables
def test_consensus_reads_the_article(spark):
    import html

    pages = {r["page_id"]: r["html"] for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    for r in entries.op2_main_text(spark, SF).collect():
        inside = re.search(r"<article>(.*?)</article>", pages[r["page_id"]], re.S)[1]
        assert r["text"] == " ".join(html.unescape(re.sub(r"<[^>]*>", " ", inside)).split())


def base_measures(text):
    w = words(text)
    windows = [tuple(w[i : i + 8]) for i in range(len(w) - 7)]
    count = Counter(windows)
    covered = {j for i, g in enumerate(windows) if count[g] > 1 for j in range(i, i + 8)}
    lines = [x for x in (text or "").split("\n") if words(x)]
    failed = len(w) < 20 or 100 * len(covered) > 30 * len(w)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered), failed


MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]


@needs_tables
def test_quality_measures_and_verdict(spark, awkward):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang")
    both = docs.unionByName(awkward.select(F.col("doc_id") + 10**6, "text", "lang").toDF("doc_id", "text", "lang"))
    text = {r["doc_id"]: r["text"] for r in both.collect()}
    rows = quality.judge(both).collect()
    for r in rows:
        assert tuple(r[c] for c in MEASURES) == base_measures(text[r["doc_id"]])
        far = (r["class_distance"] or 0) > quality.MOST_CLASS or (r["word_distance"] or 0) > quality.MOST_WORD
        assert r["kept"] == (not r["base_failed"] and not far)
    good = {r["doc_id"] for r in spark.read.parquet(f"{SF}/labels.parquet").where("quality = 1").collect()}
    judged = [r for r in rows if r["doc_id"] in good and not r["base_failed"]]
    assert judged and all(r["kept"] for r in judged)


def test_quality_references(spark):
    """Junk that fails the base rules doesn't shape its language's reference; an empty table gives no rows."""
    junk = [(i, "x9#z " * 200, "en") for i in range(20)]
    r = random.Random(2)
    good = [(100 + i, " ".join(r.choice(["the", "of", "and", "house", "river", "walk", "green", "to", "in", "stone", "is", "was"]) for _ in range(300)), "en") for i in range(10)]
    strange = (200, " ".join(f"{a}#|{b}" for a, b in zip(range(1000, 1200), range(5000, 5200))), "en")
    rows = {x["doc_id"]: x for x in quality.judge(spark.createDataFrame([*junk, *good, strange, (300, "слово и дело " + " ".join(f"слов{c}" for c in "абвгдежзиклмнопрстуфхц"), None)], "doc_id long, text string, lang string")).collect()}
    assert all(rows[i]["base_failed"] for i in range(20)) and all(rows[100 + i]["kept"] for i in range(10))
    assert not rows[200]["base_failed"] and not rows[200]["kept"] and rows[300]["kept"]
    assert quality.judge(spark.createDataFrame([], "doc_id long, text string, lang string")).count() == 0


def test_divergence(spark):
    row = spark.range(1).select(F.array(F.lit(0.5), F.lit(0.5), F.lit(0.0)).alias("p"), F.array(F.lit(0.0), F.lit(0.5), F.lit(0.5)).alias("q")).select(quality.divergence(F.col("p"), F.col("q")).alias("d"), quality.divergence(F.col("p"), F.col("p")).alias("same")).first()
    assert abs(row["d"] - 0.5**0.5) < 1e-12 and row["same"] == 0


def test_quality_runs_no_python(spark, awkward):
    plan = quality.measures(awkward)._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def test_toxicity_learns_and_scores_all_windows(spark, awkward):
    r = random.Random(4)
    vocabulary = ["".join(r.choice("abcdefgh") for _ in range(5)) for _ in range(300)]

    def text(toxic):
        w = [r.choice(vocabulary) for _ in range(r.randrange(20, 120))]
        if toxic:
            w[r.randrange(len(w))] = r.choice(["zorkish", "zorkable", "zorkier"])
        return " ".join(w)

    labels = np.array([i % 2 for i in range(300)])
    net = toxicity.Network().fit([text(k) for k in labels], labels, steps=120)
    clean, bad = net.scores([text(0) for _ in range(50)]), net.scores([text(1) for _ in range(50)])
    assert (clean < 0.7).mean() > 0.9 and (bad >= 0.7).mean() > 0.9
    late = " ".join(r.choice(vocabulary) for _ in range(5000)) + " zorkish"
    assert net.scores([late])[0] >= 0.7
    out = toxicity.score(awkward, net)
    assert out.count() == len(AWKWARD) and out.where("score < 0 or score > 1 or score is null").count() == 0
    kept = toxicity.without_toxic(awkward, net)
    assert kept.columns == awkward.columns
    assert toxicity.score(awkward, None).where("score <> 0 or predicted <> 0").count() == 0


def test_gradients():
    net = toxicity.Network()
    f = toxicity.Features(["the idiot is here now " * 10, "a b c", ""])
    label = np.array([1.0, 0.0, 0.0])

    def loss():
        z = net.logits(f).astype(np.float64)
        first = np.searchsorted(f.text, np.arange(3))
        top = np.maximum.reduceat(z, first)
        p = toxicity.sigmoid(top + np.log(np.add.reduceat(np.exp(toxicity.SOFT * (z - top[f.text])), first)) / toxicity.SOFT)
        return -np.mean(label * np.log(p) + (1 - label) * np.log(1 - p))

    for k, g in net.learn(f, label, np.zeros(len(f.bucket), bool)).items():
        at = np.unravel_index(np.abs(g).argmax(), g.shape)
        old = net.p[k][at]
        net.p[k][at] = old + 0.02
        up = loss()
        net.p[k][at] = old - 0.02
        slope, net.p[k][at] = (up - loss()) / 0.04, old
        assert abs(slope - g[at]) < 0.05 * abs(g[at]) + 1e-4, k


@needs_tables
def test_language(spark, awkward):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) / len(got) > 0.98
    rows = {r["doc_id"]: r for r in langid.identify(awkward, langid.learn(docs)).collect()}
    assert all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 for i in (1, 2, 3)) and rows[4]["lang_pred"] != "und"
    assert {r["lang_pred"] for r in langid.identify(awkward.where("false"), langid.learn(docs)).collect()} == set()


def grams_plain(text):
    t = re.sub(" +", " ", "".join(c if c.isalpha() else " " for c in f" {text.lower()} "))
    count = Counter(t[i : i + n] for n in (1, 2, 3) for i in range(len(t) - n + 1))
    del count[" "]
    return count


def test_language_against_brute_force(spark):
    """Profiles and distances by plain counting, over scripts with many letters, ties and repeated rows."""
    r = random.Random(11)
    scripts = {"aa": "abcdefgh ", "bb": "bcdefghi  ", "el": "αβγδεζηθ ", "zh": "".join(map(chr, range(0x4E00, 0x4E90))) + "   ", "ru": "абвгдежз. 1"}
    docs = [(i, "".join(r.choice(scripts[lang]) for _ in range(r.randrange(1, 400))), lang) for i, lang in enumerate(list(scripts) * 30)]
    docs += [docs[3], (900, "x" * 50, None), (901, "12 34", "aa"), (902, None, "bb")]
    frame = with_clashes(spark.createDataFrame(docs, "doc_id long, text string, lang string"))
    import zlib

    total = {lang: Counter() for lang in scripts}
    for i, t, lang in docs:
        if lang and t is not None and zlib.crc32(str(i).encode()) % 4 != 2:
            total[lang] += grams_plain(t)
    order = lambda c: [g for g, _ in sorted(c.items(), key=lambda x: (-x[1], len(x[0]), [1 if y == " " else ord(y) for y in x[0]]))][: langid.RANKS]
    profile = {lang: {g: k for k, g in enumerate(order(c))} for lang, c in total.items()}
    want = Counter()
    for i, t, _ in docs:
        own = order(grams_plain(t)) if t else []
        if not own:
            want[i, "und", 0.0] += 1
            continue
        far = {lang: sum(abs(p[g] - k) if g in p else langid.RANKS for k, g in enumerate(own)) for lang, p in profile.items()}
        best = min(sorted(far), key=far.get)
        want[i, best, round(1 - far[best] / (langid.RANKS * len(own)), 9)] += 1
    got = Counter((x["doc_id"], x["lang_pred"], round(x["score"], 9)) for x in langid.identify(frame).collect())
    assert got == want
    assert langid.identify(spark.createDataFrame([], "doc_id long, text string, lang string")).count() == 0


def test_decontamination_against_brute_force(spark, awkward):
    r = random.Random(6)
    vocabulary = [f"w{i}" for i in range(400)]
    items = [(i, " ".join(r.choice(vocabulary) for _ in range(r.randrange(3, 40)))) for i in range(12)] + [(50, None), (51, ""), (52, "Élan Vital DE LA mer bleue ET grise")]
    docs = []
    for d in range(60):
        w = [r.choice(vocabulary) for _ in range(80)]
        if d % 3 == 0:
            p = items[d % 12][1].split()
            if d % 2:
                p[len(p) // 2] = "changed"
            w[10:10] = [x.upper() + "," for x in p]
        docs.append((100 + d, " ".join(w)))
    docs.append((99, "zz ÉLAN vital de la mer bleue et grise. yy"))
    frame = spark.createDataFrame(docs, "doc_id long, text string").unionByName(awkward.select("doc_id", "text"))
    bench = with_clashes(spark.createDataFrame(items, "item_id long, text string"))
    got = {(x["doc_id"], x["item_id"]): x for x in decontam.contaminated(with_clashes(frame), bench).collect()}

    def norm(t):
        return [y for y in (re.sub(r"[^a-z0-9\x80-\U0010ffff]", "", x) for x in words((t or "").lower())) if y]

    def shingles(w):
        return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4)))

    want = {}
    for d, t in docs:
        w = norm(t)
        for i, text in items:
            n = len(p := norm(text))
            if n:
                q = shingles(p)
                best = max((sum((a & q).values()) / sum((a | q).values()) for a in (shingles(w[s : s + n]) for s in range(len(w) - n + 1))), default=0)
                if best >= 0.8:
                    want[d, i] = best
    assert want and {k for k in got if k[0] and k[0] >= 99} == set(want)
    assert all(abs(got[k]["similarity"] - v) < 1e-9 for k, v in want.items())
    assert decontam.contaminated(frame, bench.where("false")).count() == 0
    assert decontam.clean(frame, bench).count() == frame.count() - len({k[0] for k in got})


def test_hamming_index_finds_all_within_the_radius():
    r = np.random.default_rng(2)
    items = decontam.Items(list(range(40)), [" ".join(f"t{x}" for x in r.integers(0, 50, 12)) for _ in range(40)])
    prints = items.print[r.integers(0, 40, 500)].copy()
    for p in prints:
        for bit in r.integers(0, 64, r.integers(0, 30)):
            p[bit // 8] ^= np.uint8(1 << (bit % 8))
    w, i = np.repeat(np.arange(500), 40), np.tile(np.arange(40), 500)
    at, d = items.candidates(prints[w], i)
    distance = np.unpackbits(prints[:, None] ^ items.print[None], axis=2).sum(axis=2)
    assert set(at.tolist()) == set(np.flatnonzero(distance.ravel() <= decontam.RADIUS).tolist()) and (d == distance.ravel()[at]).all()
    assert sum(x + 1 for x in decontam.LIMITS) == decontam.RADIUS + 1


def test_decontamination_work_follows_shared_shingles():
    """Texts without an item's shingles make no pair; one with an item makes pairs with that item alone."""
    r = random.Random(3)
    items = decontam.Items(list(range(300)), [" ".join(f"i{i}x{r.randrange(10**6)}" for _ in range(20)) for i in range(300)])
    passage = decontam.Words([" ".join(f"p{k}" for k in range(200))], decontam.KEEP).hash
    item = items.features[7]
    assert not np.isin(decontam.shingles(passage, 5), items.known[5]).any()
    seen = Counter()
    own = decontam.Words([" ".join(f"p{k}" for k in range(50))], decontam.KEEP).hash
    found = decontam.search(own, items, 0.8, {5: (np.array([10]), np.searchsorted(items.known[5], item[:1]))}, seen)
    assert found == [] and 0 < seen["pairs"] <= 20


def test_decontamination_takes_ids_of_any_type(spark):
    bench = spark.createDataFrame([("q1", "one two three four five six seven eight")], "item_id string, text string")
    docs = spark.createDataFrame([("d1", "zero one two three four five six seven eight nine"), ("d2", "else")], "doc_id string, text string")
    assert [(x["doc_id"], x["item_id"]) for x in decontam.contaminated(docs, bench).collect()] == [("d1", "q1")]
    pairs = spark.createDataFrame([("b", "a b c d e f g"), ("a", "A b c d e f g"), ("c", "x")], "doc_id string, text string")
    assert {(x["doc_id"], x["component_id"]) for x in neardup.near_duplicates(pairs).collect()} == {("a", "a"), ("b", "a"), ("c", "c")}


def fill_plainly(amount, children):
    """Shares of children {name: (supply, weight)}, as fractions: by weight, what one can't take refilled among the others."""
    from fractions import Fraction

    share, left, active = dict.fromkeys(children, Fraction(0)), Fraction(amount), {c for c, (s, w) in children.items() if w > 0 and s > 0}
    while active and left > 0:
        per = left / sum(children[c][1] for c in active)
        full = {c for c in active if per * children[c][1] >= children[c][0]}
        if not full:
            return share | {c: per * children[c][1] for c in active}
        for c in full:
            share[c] = Fraction(children[c][0])
            left -= children[c][0]
        active -= full
    return share


def budgets_of(spark, supply, budget, weights=None):
    depth = len(next(iter(supply)))
    rows = [(*map(mixing.code, k), v) for k, v in supply.items()]
    frame = spark.createDataFrame(rows, ", ".join([*(f"l{i} string" for i in range(depth)), "supply long"]))
    return {tuple(None if x == "null" else x[1:] for x in r[:depth]): r["budget"] for r in mixing.budgets(frame, budget, weights).collect()}


def test_budgets_refill_siblings_before_ancestors(spark):
    supply = {("a", "x", "1"): 10, ("a", "x", "2"): 100, ("a", "y", "1"): 100, ("b", "x", None): 1000}
    got = budgets_of(spark, supply, 200)
    assert got == {("a", "x", "1"): 10, ("a", "x", "2"): 40, ("a", "y", "1"): 50, ("b", "x", None): 100}  # what 1 lacks goes to its sibling 2
    assert budgets_of(spark, supply, 10**6) == supply
    assert budgets_of(spark, supply, 100, {("b",): 3})["b", "x", None] == 75
    assert budgets_of(spark, supply, 100, {("b", "x", None): 0})["b", "x", None] == 0
    most = {("a",): 10**17 + 1, ("b",): 10**17}
    assert sum(budgets_of(spark, most, 10**17 + 1, {("a",): 1 / 3}).values()) == 10**17 + 1


def test_budgets_against_plain_filling(spark):
    r = random.Random(5)
    supply = {(f"d{d}", f"l{x}", f"s{s}"): r.choice([0, 1, 7, r.randrange(10_000)]) for d in range(4) for x in range(4) for s in range(r.randrange(1, 9))}
    weights = {p[:n]: r.choice([0, 0.5, 1, 2.25, 7]) for p in supply for n in (1, 2, 3) if r.random() < 0.6}
    total = sum(supply.values())
    w = lambda p: round(weights.get(p, 1) * mixing.WEIGHT_UNIT)
    useful = {p: 0 if any(w(p[:n]) == 0 for n in (1, 2, 3)) else s for p, s in supply.items()}
    for budget in (0, 17, total // 3, total):
        got = budgets_of(spark, supply, budget, weights)
        assert set(got) == set(supply) and sum(got.values()) == min(budget, sum(useful.values()))
        level = {(): min(budget, sum(useful.values()))}
        for depth in (1, 2, 3):
            given = {}
            for p, x in got.items():
                given[p[:depth]] = given.get(p[:depth], 0) + x
            for up, amount in level.items():
                children = {q: (sum(s for p, s in useful.items() if p[:depth] == q), w(q)) for q in given if q[: depth - 1] == up}
                for q, share in fill_plainly(amount, children).items():
                    assert abs(given[q] - share) < 1  # whole tokens
            level = given


@needs_tables
def test_mixing_takes_prefixes(spark, awkward):
    docs = spark.read.parquet(f"{SF}/documents.parquet").unionByName(awkward.select("doc_id", "text", "lang", "source"), allowMissingColumns=True)
    rows = mixing.mix_sources(docs, fraction=0.6, epochs=2).collect()
    assert len(rows) == docs.count()
    text = [(r["doc_id"], len(words(r["text"]))) for r in docs.collect()]
    assert Counter((r["doc_id"], r["n_tokens"]) for r in rows) == Counter(text)
    leaves = {}
    for r in rows:
        leaves.setdefault((r["domain"], r["lang"], r["source"]), []).append(r)
    for leaf in leaves.values():
        taken = sum(r["copies"] * r["n_tokens"] for r in leaf)
        over = [r["n_tokens"] for r in leaf if r["copies"] == min(x["copies"] for x in leaf)]
        assert taken <= leaf[0]["leaf_budget"] and max(r["copies"] for r in leaf) - min(r["copies"] for r in leaf) <= 1
        assert taken + max(over) >= min(leaf[0]["leaf_budget"], 2 * sum(r["n_tokens"] for r in leaf))
    assert mixing.mix_sources(docs.where("false")).count() == 0
    assert mixing.mix_sources(docs, weights=mixing.TARGET_WEIGHTS).count() == docs.count()


@needs_tables
def test_shards_are_contiguous_and_even(spark, awkward):
    import zlib

    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").unionByName(awkward.select("doc_id", "text"))
    rows = sharding.byte_shards(docs, 7).collect()
    want = Counter((r["doc_id"], len((r["text"] or "").encode()) + 16, zlib.crc32((r["text"] or "").encode())) for r in docs.collect())
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == want
    total, most = sum(r["size"] for r in rows), max(r["size"] for r in rows)
    shards = {}
    for r in rows:
        shards.setdefault(r["shard"], []).append(r)
    last = (-1,)
    for s in sorted(shards):
        assert sorted(r["slot"] for r in shards[s]) == list(range(len(shards[s])))
        assert abs(sum(r["size"] for r in shards[s]) - total / 7) <= most
        ids = [-1 if r["doc_id"] is None else r["doc_id"] for r in shards[s]]
        assert min(ids) >= last[0]
        last = (max(ids),)
    assert sharding.byte_shards(docs.where("false")).count() == 0


def near_brute(rows, k=5, percent=85):
    sets = {}
    for i, t in rows:
        if i is not None:
            w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
            sets.setdefault(i, []).append(frozenset(tuple(w[a : a + k]) for a in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else []))
    parent = {i: i for i in sets}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    flat = [(i, s) for i, ss in sets.items() for s in ss if s]
    for x, (i, s) in enumerate(flat):
        for j, u in flat[:x]:
            if 100 * len(s & u) >= percent * len(s | u):
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    return {i: find(i) for i in sets}, {i: len(ss[0]) for i, ss in sets.items()}


def test_near_duplicates_against_brute_force(spark, awkward):
    r = random.Random(8)
    vocabulary = [f"v{i}" for i in range(3000)]
    base = [[r.choice(vocabulary) for _ in range(150)] for _ in range(6)]
    docs = [(i, t) for i, t in AWKWARD]
    for n in range(140):
        w = list(base[n % 6])
        for _ in range(r.choice([0, 1, 1, 2, 3, 5])):
            w[r.randrange(150)] = r.choice(vocabulary)
        docs.append((100 + n, " ".join(w)))
    want, sizes = near_brute(docs)
    got = neardup.near_duplicates(with_clashes(spark.createDataFrame(docs, "doc_id long, text string"))).collect()
    assert len(got) == len(docs)
    for row in got:
        if row["doc_id"] is None:
            assert row["component_id"] is None and row["kept"]
        else:
            assert row["component_id"] == want[row["doc_id"]] and row["n_shingles"] == sizes[row["doc_id"]]
            assert row["kept"] == (row["doc_id"] == row["component_id"])
    assert neardup.near_duplicates(awkward.where("false")).count() == 0


def test_components_of_a_path(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "x long, y long")
    assert {(r["node"], r["root"]) for r in neardup.components(links).collect()} == {(i, 0) for i in range(1, 41)} | {(101, 100)}


def test_licenses(spark, awkward):
    notice = re.sub("[{}]", "", licenses.TEMPLATES["Apache-2.0-notice"])
    grant = licenses.TEMPLATES["MIT-grant"]
    docs = [(100, f"Some text here.\n{notice}\nmore"), (101, grant.upper().replace("FREE OF CHARGE", "without any charge")), (102, "Released under the sky."), (103, f"{notice} and {notice}")]
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    rows = licenses.scan_licenses(with_clashes(frame.unionByName(awkward.select("doc_id", "text")))).collect()
    found = {(r["doc_id"], r["template"]) for r in rows}
    assert found == {(100, "Apache-2.0-notice"), (101, "MIT-grant"), (103, "Apache-2.0-notice")}
    assert sum(r["doc_id"] == 103 for r in rows) == 2
    one = next(r for r in rows if r["doc_id"] == 100)
    assert docs[0][1].encode()[one["start_byte"] : one["end_byte"]].decode() == notice and one["coverage"] == 1
    assert 0.8 <= next(r for r in rows if r["doc_id"] == 101)["coverage"] < 1


def test_license_is_named_by_its_identifying_words(spark):
    index = licenses.index_of(tuple(licenses.TEMPLATES.items()))
    named = lambda t: [index.names[x[1]] for x in licenses.scan([t], index)]
    assert named("Licensed under CC BY-ND 4.0.") == ["CC-BY-ND-4.0-notice"]
    assert named("This work is licensed under the GNU General Public License, version 2.") == ["GPL-2.0-notice"]
    assert named("Released under the BSD License.") == ["BSD-notice"]
    assert named("This project is licensed under the ISC License.") == ["ISC-licensed"]
    assert named("This work is licensed under a Creative Commons Attribution-NonCommercial 3.0 Unported License.") == ["CC-BY-NC-3.0-work"]
    assert named("Licensed under the Apache License, Version 1.1.") == ["Apache-1.1-notice"]
    assert named("Licensed under the Apache License, Version 9.") == [] and named("Released under the Foo License.") == []
    assert not any(n.startswith("GPL") for n in named("This work is licensed under the GNU Lesser General Public License, version 3."))
    for name, text in licenses.TEMPLATES.items():
        assert named(re.sub("[{}]", "", text)) == [name]
    assert licenses.scan_licenses(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_licenses_against_alignment_everywhere():
    """Templates with a fifth of their words replaced: every match that an unbanded alignment finds is found."""
    index = licenses.index_of(tuple(licenses.TEMPLATES.items()))
    r, found, lost = random.Random(1), 0, 0
    for n, text in enumerate(licenses.TEMPLATES.values()):
        plain, free = re.sub("[{}]", "", text).split(), np.flatnonzero(~index.marked[n]).tolist()
        for _ in range(12):
            changed = set(r.sample(free, min(len(free), len(plain) // 5)))
            doc = " ".join(["pad"] * r.randrange(5) + [f"zz{r.randrange(99)}" if i in changed else w for i, w in enumerate(plain)] + ["tail"] * r.randrange(5))
            h = licenses.Words([doc], licenses.KEEP).hash
            m, s, e, k = licenses.align(index.words[n], h, -len(index.words[n]), len(h), index.marked[n])
            if m >= licenses.LEAST_COVERAGE * len(index.words[n]) and k == index.marked[n].sum():
                found += 1
                lost += not licenses.scan([doc], index)
    assert found > 200 and lost == 0


@needs_tables
def test_pipeline_stages_chain(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, kept, SF)
        assert out.columns == columns
        kept = spark.createDataFrame(out.collect(), docs.schema)
        if name == "near_duplicates":
            want, _ = near_brute([(r["doc_id"], r["text"]) for r in kept.collect()])
            assert all(i == c for i, c in want.items())
        if name == "decontamination":
            assert decontam.contaminated(kept, spark.read.parquet(f"{SF}/benchmark.parquet")).count() == 0
    ids = {r["doc_id"] for r in kept.collect()}
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, SF).collect()} == ids


def test_pipeline_on_awkward_rows(spark, awkward, tmp_path):
    docs = awkward.select("doc_id", "text", "lang", "source", F.lit(0).cast("long").alias("n_chars"))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 0
