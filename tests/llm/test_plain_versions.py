"""Trained operators against plain versions with dictionaries."""

import math
import random
import zlib
from collections import Counter, defaultdict

import pytest

from tracewalk.llm.language import BITS, EVIDENCE, HOST_WEIGHT, identify
from tracewalk.llm.urls import ORDER, STRENGTH, filter_urls


def plain_posteriors(rows):
    """(language, confidence) of (text, declared, host) rows by the formulas, trigram by trigram."""
    languages = [x for x, _ in sorted(Counter(d for _, d, _ in rows if d).items(), key=lambda x: (-x[1], x[0]))]
    grams = lambda t: [t.encode().lower()[i : i + 3] for i in range(len(t.encode()) - 2)]
    seen = {x: Counter() for x in languages}
    for t, d, _ in rows:
        if d:
            seen[d].update(grams(t or ""))
    size = {x: sum(c.values()) + 0.5 * (1 << BITS) for x, c in seen.items()}

    def evidence(t):
        g = grams(t or "")
        each = [sum(math.log((seen[x][k] + 0.5) / size[x]) for k in g) * min(len(g), EVIDENCE) / max(len(g), 1) for x in languages]
        return [v - max(each) for v in each]

    letters = lambda t: any(c.isalpha() for c in t or "")
    by = {"declared": defaultdict(Counter), "host": defaultdict(Counter)}
    everywhere = Counter()
    for t, d, h in rows:
        if letters(t):
            e = evidence(t)
            k = e.index(max(e))
            everywhere[k] += 1
            by["declared"][d][k] += 1
            by["host"][h][k] += 1
    total, n = sum(everywhere.values()), len(languages)
    prior = [(everywhere[k] + 1) / (total + n) for k in range(n)]
    # one suffix, the null one: it is counted like any other value
    rest = [(everywhere[k] + 1) / (everywhere[k] + 2) * prior[k] for k in range(n)]
    rest = [x / sum(rest) for x in rest]
    out = []
    for t, d, h in rows:
        declared = [math.log((by["declared"][d][k] + 1 if d in by["declared"] else 1) / (everywhere[k] + len(by["declared"]) + 1)) for k in range(n)]
        host = [by["host"][h][k] + HOST_WEIGHT * rest[k] for k in range(n)] if h in by["host"] else rest
        logit = [a + b + math.log(c / sum(host)) for a, b, c in zip(evidence(t), declared, host, strict=True)]
        best = max(logit)
        out.append((languages[logit.index(best)], 1 / sum(math.exp(x - best) for x in logit)))
    return out


def test_posteriors_equal_a_plain_version(spark):
    rng = random.Random(4)
    words = {"en": "the of and house water small".split(), "de": "der und ein haus wasser klein".split(), "fr": "le et une maison eau petit".split()}
    rows = []
    for i in range(150):
        true = rng.choice(list(words))
        said = true if rng.random() < 0.8 else rng.choice([None, *words])
        rows.append((" ".join(rng.choice(words[true]) for _ in range(rng.randint(0, 9))), said, rng.choice(["a", "b", None]) if true != "fr" else "c"))
    rows += [(None, "en", "a"), ("", None, "z"), ("12 34", "de", "new")]
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "doc_id long, text string, lang string, source string")
    got = {r["doc_id"]: r for r in identify(df).collect()}
    for i, (language, confidence) in enumerate(plain_posteriors(rows)):
        assert got[i]["confidence"] == pytest.approx(confidence, abs=1e-4)
        if confidence > 0.51:
            assert got[i]["language"] == language


def test_many_languages_each_have_a_model(spark):
    """More languages than any fixed short list, with regional tags."""
    rows, n = [], 0
    for a in "abcdefghij":
        for b in "klmno":
            for _ in range(4):
                rows.append((n, f"{a}{b}x{b}{a} " * 6, f"{a}{b}-XX" if n % 2 else a + b, "s"))
                n += 1
    got = identify(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()
    assert len({r["language"] for r in got}) == 50 and all(r["language"] == r["lang"][:2] for r in got)


def plain_scores(urls, verdict):
    counts = {v: (Counter(), Counter()) for v in ("allow", "block")}

    def contexts(u):
        raw = u.encode()
        for i, c in enumerate(raw):
            for k in range(ORDER + 1):
                yield k, tuple(raw[j] if j >= 0 else None for j in range(i - k, i)), c

    for u in urls:
        v = verdict[u]
        if v and zlib.crc32(u.encode()) % 5:
            for k, context, c in contexts(u):
                counts[v][0][k, context, c] += 1
                counts[v][1][k, context] += 1

    def score(u):
        total, p = 0.0, {}
        for k, context, c in contexts(u):
            for v, (joint, alone) in counts.items():
                p[v] = (joint[k, context, c] + STRENGTH * (p[v] if k else 1 / 256)) / (alone[k, context] + STRENGTH)
            if k == ORDER:
                total += math.log(p["allow"]) - math.log(p["block"])
        return total / max(1, len(u.encode()))

    return [score(u) for u in urls]


def test_url_scores_equal_a_plain_version(spark):
    rng = random.Random(8)
    urls = [f"http://{rng.choice(['shop', 'news', 'a', 'müll'])}.{rng.choice(['com', 'net', 'org'])}/{rng.choice(['es', 'fr', 'en', 'x'])}/{rng.randrange(30)}" for _ in range(200)] + ["", "no scheme", "http://q.org/" + "z" * 700]
    got = {r["page_id"]: r for r in filter_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).collect()}
    verdict = {u: got[i]["verdict"] if got[i]["rule"] else None for i, u in enumerate(urls)}
    distinct = Counter(urls)
    assert len(distinct) < len(urls)  # repeated rows count as often as they occur
    for i, want in enumerate(plain_scores(urls, verdict)):
        assert got[i]["score"] == pytest.approx(want, abs=1e-9)
