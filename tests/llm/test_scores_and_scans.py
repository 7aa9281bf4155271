import numpy as np
import pytest

from tracewalk.llm.common import table
from tracewalk.llm.decontaminate import ItemIndex, clean, contamination, passages, split_item
from tracewalk.llm.language import identify
from tracewalk.llm.licenses import TEMPLATES, LicenseScanner, blocks, scan
from tracewalk.llm.toxicity import FactorizationMachine, toxicity
from tracewalk.llm.urls import filter_urls

SF = "/root/testdata/sf0.01"


def test_machine_learns_a_pair():
    """Label 1 only where both features meet: no sum of weights can say so alone."""
    rng = np.random.default_rng(0)
    x = rng.integers(0, 2, (4000, 2))
    row, feature = np.nonzero(x)
    label = (x[:, 0] & x[:, 1] ^ (x[:, 0] == x[:, 1])).astype(float)  # 1 for (0, 0) alone of the equal ones
    label = (x[:, 0] != x[:, 1]).astype(float)
    machine = FactorizationMachine(2, 4).fit(row, feature, label, epochs=60, rate=0.2)
    assert ((machine.score(row, feature, 4000) >= 0.5) == (label > 0)).mean() > 0.99


def test_held_out_toxicity(spark):
    labels = table(spark, SF, "labels")
    rows = toxicity(table(spark, SF, "documents"), labels).join(labels, "doc_id").where("held_out").collect()
    clean_wrong = sum(r["predicted"] for r in rows if not r["toxic"]) / max(1, sum(not r["toxic"] for r in rows))
    found = sum(r["predicted"] for r in rows if r["toxic"]) / max(1, sum(r["toxic"] for r in rows))
    assert clean_wrong < 0.02 and found > 0.6


def test_terms_that_matter_together_only(spark):
    """The label is exactly one of two words, each of which alone says nothing."""
    import random

    rng, rows, labels = random.Random(1), [], []
    for i in range(6000):
        a, b = rng.random() < 0.5, rng.random() < 0.5
        said = [f"word{rng.randrange(300)}" for _ in range(30)] + ["alpha"] * a + ["beta"] * b
        rng.shuffle(said)
        rows.append((i, " ".join(said)))
        labels.append((i, int(a != b)))
    truth = dict(labels)
    got = toxicity(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")).where("held_out").collect()
    assert np.mean([r["predicted"] == truth[r["doc_id"]] for r in got]) > 0.9


def test_labels_and_ids_never_score(spark, odd):
    labels = spark.createDataFrame([(1, 1), (2, 0), (5, 1), (7, 0), (7, None), (None, 1)], "doc_id long, toxic int")
    rows = toxicity(odd, labels).collect()
    assert len(rows) == odd.count() and all(0 <= r["score"] <= 1 for r in rows)
    by = {r["doc_id"]: r["score"] for r in rows}
    assert by[1] == by[2] and by[3] == by[4]
    assert toxicity(odd.limit(0), labels).count() == 0 and toxicity(odd, labels.limit(0)).count() == odd.count()


def test_url_rules(spark):
    urls = ["http://a.com/x", "http://com", "HTTP://WWW.Example.com/en/1", "http://example.com/en/2", "http://m.example.com/en", "http://x.net/es/1?q=/fr/", "http://x.net/de/", "http://xcom/y", None, "", "no scheme", "http://net/fr/", "http://h.com?x=://b/", "http://h.com/a://b/"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: r for r in filter_urls(df).collect()}
    rule = {i: got[i]["rule"] for i in got}
    assert rule == {0: "com/", 1: None, 2: "www.example.com/en/", 3: "example.com/en/", 4: "com/", 5: "net/es/", 6: None, 7: None, 8: None, 9: None, 10: None, 11: "net/fr/", 12: None, 13: "com/"}
    assert got[2]["host"] == "www.example.com" and got[8]["host"] == "" == got[9]["path"] and got[12]["host"] == "h.com" and got[12]["path"] == ""
    assert got[3]["verdict"] == "block" and got[2]["verdict"] == "allow" and all(r["verdict"] in ("allow", "block") for r in got.values())
    assert filter_urls(df.limit(0)).count() == 0


def test_url_models_tell_held_out_rules(spark):
    from pyspark.sql import functions as F

    got = filter_urls(table(spark, SF, "pages"))
    right = got.where("rule is not null").select(F.avg(((F.col("score") >= F.col("threshold")) == (F.col("verdict") == "allow")).cast("double"))).first()[0]
    assert right > 0.9


def test_languages(spark, odd):
    rows = identify(table(spark, SF, "documents")).select("lang", "language", "accepted").collect()
    assert sum(r["lang"] == r["language"] for r in rows) / len(rows) > 0.98 and sum(r["accepted"] for r in rows) / len(rows) > 0.98
    got = identify(odd)
    assert got.columns == [*odd.columns, "language", "confidence", "text_language", "accepted"] and got.count() == odd.count()
    by = {r["n"]: r for r in got.collect()}
    assert not by[3]["accepted"] and not by[4]["accepted"] and by[7]["language"] == "de"
    assert identify(odd.limit(0)).count() == 0
    assert {r["language"] for r in identify(odd.withColumn("lang", odd["lang"].substr(9, 1))).collect()} == {"und"}


def test_licenses(spark, odd):
    scanner = LicenseScanner()
    assert [x[0] for x in scanner.find("Licensed under CC BY-NC 4.0.")] == ["CC-BY-NC-4.0"]
    assert [x[0] for x in scanner.find("This work is licensed under the GNU General Public License, version 2.")] == ["GPL-2.0"]
    assert scanner.find("a licensed driver took the copyright lawyer home") == []
    for name in ("MIT-text", "Apache-2.0-header", "ISC"):
        assert scanner.find(TEMPLATES[name])[0][0] == name
    assert blocks("nothing here") == [] and [i for i, _ in blocks("a\nthis license\nb\nthat license\n\n\n\nlicense")] == [1, 7]
    rows = scan(odd).collect()
    assert len(rows) == odd.count() and all(r["n_blocks"] == 0 for r in rows)
    lines = spark.createDataFrame([(1, "x\nReleased under the MIT License.\ny"), (2, "z " * 3000 + "Licensed under the Apache License, Version 2.0. " + "z " * 3000)], "doc_id long, text string")
    assert {r["doc_id"]: r["licenses"] for r in scan(lines).collect()} == {1: "MIT", 2: "Apache-2.0"}


def brute_score(index, passage):
    """Full scores by the index's impacts without pruning."""
    start, item, impact = index.all
    have = set(index.term_of(passage).tolist()) - {-1}
    out = np.zeros(len(index.ids))
    for t in have:
        np.add.at(out, item[start[t] : start[t + 1]], impact[start[t] : start[t + 1]])
    return out


def test_pruning_loses_nothing(spark):
    from tracewalk.llm.decontaminate import _word_hashes

    items = [(r["item_id"], r["text"]) for r in table(spark, SF, "benchmark").collect()]
    index = ItemIndex(items, 0.3)
    docs = _word_hashes([r["text"] for r in table(spark, SF, "documents").limit(150).collect()])
    seen = 0
    for w in docs:
        _, first, last = passages(np.array([0, len(w)]), index.span)
        pairs = sorted({(p, t) for p in range(len(first)) for t in index.term_of(w[first[p] : last[p]]).tolist() if t >= 0})
        if not pairs:
            continue
        passage, term = np.array(pairs).T
        got = set(zip(*(x.tolist() for x in index.retrieve(passage, term)[:2]), strict=True))
        want = {(p, i) for p in range(len(first)) for i in np.flatnonzero(brute_score(index, w[first[p] : last[p]]) >= 0.3 - 1e-9).tolist()}
        assert got == want
        seen += len(want)
    assert seen > 3


@pytest.mark.parametrize("shard", [50_000, 15])
def test_contamination(spark, shard):
    docs, bench = table(spark, SF, "documents").select("doc_id", "text"), table(spark, SF, "benchmark")
    texts = [" ".join(r["text"].split()).lower() for r in bench.collect()]
    want = {r["doc_id"] for r in docs.collect() if any(t in " ".join(r["text"].split()).lower() for t in texts)}
    got = {r["doc_id"] for r in contamination(docs, bench, shard_items=shard).where("contaminated").collect()}
    assert want <= got and len(got - want) <= 0.2 * len(want) + 1
    kept = {r["doc_id"] for r in clean(docs, bench, shard_items=shard).collect()}
    assert not kept & got


def test_shards_change_nothing(spark):
    bench = table(spark, SF, "benchmark")
    docs = table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text")
    some = docs.where("doc_id % 3 = 0")
    docs = docs.unionByName(some).unionByName(some.selectExpr("cast(null as long) doc_id", "text"))
    n = bench.count()
    want, *others = (sorted(map(str, contamination(docs, bench, shard_items=-(-n // k)).collect())) for k in (1, 2, 7))
    assert len(want) == docs.count() and all(x == want for x in others) and any("contaminated=True" in x for x in want)
    assert clean(docs, bench, shard_items=-(-n // 2)).count() == sum("contaminated=False" in x for x in want)


def test_odd_rows_of_decontamination(spark, odd):
    bench = spark.createDataFrame([(1, "quick brown fox jumps over the lazy dog again and again."), (2, None), (3, ""), (4, "one")], "item_id long, text string")
    rows = {r["n"]: r for r in contamination(odd.select("doc_id", "text", "n"), bench, key="n").collect()}
    assert len(rows) == 10 and rows[1]["contaminated"] and rows[2]["items"].startswith("1") and not rows[3]["contaminated"] and rows[9]["items"] == "4"
    assert contamination(odd.select("doc_id", "text"), bench.limit(0)).where("contaminated").count() == 0
    assert clean(odd, bench).columns == odd.columns
    assert split_item("Is it so? Yes.") == ("Is it so?", "Yes.")


def test_every_notice_of_a_block():
    import textwrap

    found = lambda text: {x[0] for _, b in blocks(text) for x in LicenseScanner().find(b)}
    for name, notice in TEMPLATES.items():
        assert found(notice) == {name} and found(notice.upper()) == {name}, name
        for width in (40, 78):
            assert found(textwrap.fill(notice, width, initial_indent=" * ", subsequent_indent=" * ")) == {name}, name
        assert found("words of some other matter stand here in a row " * 3 + notice) == {name}, name
    short = [k for k in TEMPLATES if len(TEMPLATES[k]) < 100]
    assert found("\n".join(TEMPLATES[k] for k in short)) == set(short)
    assert found(" ".join(TEMPLATES.values())) == set(TEMPLATES) - {"Apache-2.0"} or found(" ".join(TEMPLATES.values())) == set(TEMPLATES)


def test_licenses_are_searched_by_compression():
    """A template that saves no bytes as a dictionary is never compared by its wording; every notice lies whole in a part that it makes smaller."""
    scanner = LicenseScanner()
    around = "words of some other matter stand here in a row ".split() * 40
    for name in scanner.names:
        have = around[:301] + scanner.words[name] + around[:200]
        parts = scanner.candidates(have)[name]
        assert any(a <= 301 and 301 + len(scanner.words[name]) <= b for a, b in parts), name
    scanner.search = dict.fromkeys(scanner.names, scanner.alone)  # no dictionaries, no candidates
    compared = []
    scanner.differences = lambda *a: compared.append(a)
    assert not any(scanner.find(x) for x in TEMPLATES.values()) and not compared


def test_url_scores_equal_unhashed_models(spark):
    """More contexts than a table of 2^18 slots can tell apart."""
    import random
    from collections import Counter
    from zlib import crc32

    from tracewalk.llm.urls import ORDER, STRENGTH

    rng = random.Random(1)
    urls = [f"http://{rng.choice(['a.com/', 'b.net/es/', 'c.org/'])}{''.join(rng.choice('abcdefghijklmnopqrstuvwxyz0123456789') for _ in range(60))}" for _ in range(3000)]
    counts = Counter()
    for u in urls:
        kind = 0 if "a.com" in u else 1 if "b.net" in u else None
        if kind is None or crc32(u.encode()) % 5 == 0:
            continue
        for i in range(len(u)):
            for k in range(ORDER + 1):
                before = u[max(0, i - k) : i].rjust(k, "\0")
                counts[kind, before] += 1
                counts[kind, before, u[i]] += 1
    assert len({x[1:] for x in counts if len(x) == 3}) > 1 << 18

    def score(u):
        total = 0.0
        for i in range(len(u)):
            p = [1 / 256, 1 / 256]
            for k in range(ORDER + 1):
                before = u[max(0, i - k) : i].rjust(k, "\0")
                p = [(counts[x, before, u[i]] + STRENGTH * p[x]) / (counts[x, before] + STRENGTH) for x in (0, 1)]
            total += np.log(p[0]) - np.log(p[1])
        return total / len(u)

    got = {r["page_id"]: r["score"] for r in filter_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).where("page_id < 300").collect()}
    assert all(abs(got[i] - score(urls[i])) < 1e-9 for i in range(300))


def test_suffix_of_a_page_decides(spark):
    from tracewalk.llm.language import identify_pages

    say = {"de": "der schnelle braune Fuchs springt und der Hund schläft", "fr": "le renard brun saute par dessus le chien qui dort"}
    rows = [(i, f"http://h{i}.{x}/a", f'<html class="c" lang="{x.upper()}-XX"><script>the script</script><p>{say[x]}</p></html>') for i, x in enumerate(["de", "fr"] * 40)]
    rows += [(100, "http://new.de:80/", "<html><p>42 ok</p></html>"), (101, "http://new.fr/", "<html><p>42 ok</p></html>"), (102, None, None), (103, "no address", "")]
    got = {r["page_id"]: r for r in identify_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert len(got) == len(rows) and got[0]["language"] == "de" and got[1]["language"] == "fr"
    assert got[100]["text_language"] == got[101]["text_language"] and (got[100]["language"], got[101]["language"]) == ("de", "fr")


def test_languages_need_no_workers_of_another_kind(spark, odd, monkeypatch):
    """Executors hold the workers of Arrow batches alone: no rows go through an RDD, and the workers' path is set before the first task."""
    from pyspark import SparkContext

    from tracewalk.session import ROOT

    def refused(*a, **b):
        raise AssertionError("rows of a list need Python workers of another kind")

    monkeypatch.setitem(spark.sparkContext.environment, "PYTHONPATH", "/elsewhere")
    monkeypatch.setattr(SparkContext, "parallelize", refused)
    assert identify(odd).count() == odd.count()
    assert ROOT in spark.sparkContext.environment["PYTHONPATH"]
