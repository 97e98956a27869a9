"""Cases in which an operator once did less than the whole job."""

import random
from collections import Counter

import numpy as np

from joinreservoir.llm import decontam, html_consensus, licenses, toxicity


def test_texts_shorter_than_an_item_are_one_window(spark):
    r = random.Random(11)
    items = [(i, [f"w{r.randrange(500)}" for _ in range(r.randrange(20, 60))]) for i in range(12)]
    docs = []
    for i, w in items:
        for drop in (0, 1, 2, 3, len(w) // 4):
            docs.append((len(docs), w[drop:]))
            docs.append((len(docs), w[: len(w) - drop]))
            docs.append((len(docs), w[:6] + w[6 + drop :]))
    docs += [(1000, ["w1"]), (1001, items[0][1][:4])]

    def shingles(w):
        return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4)))

    want = {}
    for d, w in docs:
        for i, p in items:
            n = min(len(w), len(p))
            q = shingles(p)
            best = max(sum((a & q).values()) / sum((a | q).values()) for a in (shingles(w[s : s + n]) for s in range(len(w) - n + 1)))
            if best >= 0.8:
                want[d, i] = (n, round(best, 9))
    texts = spark.createDataFrame([(d, " ".join(w)) for d, w in docs], "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in items], "item_id long, text string")
    got = decontam.contaminated(texts, bench).collect()
    assert {(r["doc_id"], r["item_id"]): (r["n_words"], round(r["similarity"], 9)) for r in got} == want
    assert any(len(w) < len(items[i][1]) for d, w in docs for e, i in want if d == e)


def test_toxicity_scores_the_window_of_every_word():
    r = random.Random(12)
    vocabulary = [f"v{i}" for i in range(300)]
    net = toxicity.Network()
    net.p["words"] = np.random.default_rng(3).standard_normal(net.p["words"].shape).astype(np.float32)
    passage = [r.choice(vocabulary) for _ in range(20)]
    texts = [[r.choice(vocabulary) for _ in range(n)] for n in (0, 1, 31, 32, 33, 56, 3000)]
    texts += [[*w[:offset], *passage, *w[offset:]] for w in [[r.choice(vocabulary) for _ in range(150)]] for offset in range(0, 150, 7)]
    got = net.scores([" ".join(w) for w in texts])
    for w, s in zip(texts, got, strict=True):
        alone = toxicity.Features([" ".join(w[a : a + toxicity.SPAN]) for a in range(max(1, len(w) - toxicity.SPAN + 1))])
        assert abs(s - toxicity.sigmoid(net.logits(alone).max())) < 1e-4


def test_main_text_is_all_of_the_article_and_of_the_path(spark):
    title, long, short = "t" * 40, "word " * 400, "tail " * 20
    pages = {
        "a": f"<article><h1>{title}</h1><div class=body>{long}</div><div class=ad>buy</div></article>",
        "b": f"<article><section>{long}</section><section>{short}</section></article><nav>menu</nav>",
        "c": f"<div class=post>{long}</div><nav>menu</nav><div class=post>{short}</div>",
        "d": "<div>" * 400 + long + "</div>" * 400,
    }
    want = {"a": f"{title} {long}", "b": f"{long}{short}", "c": f"{long}{short}", "d": long}
    for url in ("https://{}.example/1", None):
        frame = spark.createDataFrame([(i, url and url.format(i), h) for i, h in pages.items()], "page_id string, url string, html string")
        assert {r["page_id"]: r["text"] for r in html_consensus.main_text(frame).collect()} == {i: t.strip() for i, t in want.items()}
    assert html_consensus.best(pages["d"])[1] == len(long.strip())


def test_licenses_finds_each_of_repeated_notices():
    index = licenses.index_of(tuple(licenses.TEMPLATES.items()))
    for name, notice in licenses.TEMPLATES.items():
        for between in ("\n", " and ", " x y z "):
            for times in (2, 3, 40):
                rows = licenses.scan([between.join([notice] * times)], index)
                assert [index.names[r[1]] for r in rows] == [name] * times, (name, between, times)
                assert len({r[4] for r in rows}) == times and all(r[2] == 1 for r in rows)


def test_licenses_finds_a_template_with_any_allowed_words_changed():
    index = licenses.index_of(tuple(licenses.TEMPLATES.items()))
    r = random.Random(13)
    for name, notice in licenses.TEMPLATES.items():
        words = [w for w in notice.split() if any(c.isalnum() for c in w)]
        n = len(words)
        lost = next(k for k in range(n, -1, -1) if n - k >= licenses.LEAST_COVERAGE * n)
        changes = [{i} for i in range(n) if lost]
        changes += [set(r.sample(range(n), k)) for k in range(1, lost + 1) for _ in range(20)]
        # spread evenly, so that the runs between are as short as can be
        changes += [{(i + 1) * (n - lost) // (lost + 1) + i for i in range(lost)}]
        for change in changes:
            text = " ".join("other" if i in change else w for i, w in enumerate(words))
            # a local alignment may leave out the ends of a text with many changes; its hashes must be found all the same
            shared = 0
            for (gram, window), (keys, owner, _) in index.kept.items():
                h = licenses.shingles(licenses.Words([f"before it {text} after it"], licenses.KEEP).hash, gram)
                shared += np.isin(h[licenses.winnow(h, window)], keys[owner == index.names.index(name)]).sum()
            assert shared, (name, text)
            if len(change) == 1:
                found = {index.names[x[1]]: x[2] for x in licenses.scan([f"before it {text} after it"], index)}
                if index.marked[index.names.index(name)][min(change)]:
                    assert name not in found, (name, text, found)  # without a word that identifies it
                    continue
                # another template may cover more of the same words
                assert found and max(found.values()) >= (n - 1) / n - 1e-9, (name, text, found)
    for text, name in (("Released under an MIT License.", "MIT-notice"), ("Licensed under the Apache Licence, Version 2.0.", "Apache-2.0-notice")):
        assert [index.names[x[1]] for x in licenses.scan([text], index)] == [name]
