import random
import re

import duckdb

from tracewalk.llm import sql
from tracewalk.llm.components import components
from tracewalk.llm.lines import dedup_runs
from tracewalk.llm.ngram_join import choose_prefix, histogram, may_link, near_duplicates, one_of_each

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute_components(rows):
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").lower())
        sets[i] = frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


def planted(seed=5):
    """Chains of near copies, large groups, common passages and short texts."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    hot = [word() for _ in range(60)]
    rows, i = [], 0
    for g in range(12):
        base = [word() for _ in range(rng.randint(5, 200))]
        for _ in range(rng.choice([1, 2, 3, 40])):
            copy = list(base)
            for _ in range(rng.randint(0, max(1, len(copy) // 60))):
                copy[rng.randrange(len(copy))] = word()
            if rng.random() < 0.5:
                base = copy  # drift: links chain on
            rows.append((i, " ".join(copy)))
            i += 1
    for _ in range(60):
        rows.append((i, " ".join([word() for _ in range(rng.randint(10, 120))] + hot)))
        i += 1
    for n in range(8):
        rows.append((i, " ".join(hot[: n % 5])))
        i += 1
    rng.shuffle(rows)
    return rows


def test_components_equal_brute_force(spark):
    rows = planted()
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows)


def test_join_equals_sql(spark, documents):
    con = duckdb.connect()
    con.execute("CREATE VIEW documents AS SELECT * FROM '/root/testdata/sf0.001/documents.parquet'")
    want = sorted(con.execute(f"SELECT doc_id, n_shingles, component_id, set_id FROM ({sql.NGRAM_JOIN})").fetchall())
    got = sorted(tuple(r) for r in near_duplicates(documents).select("doc_id", "n_shingles", "component_id", "set_id").collect())
    assert got == want


def test_odd_rows_of_the_join(odd):
    rows = near_duplicates(odd).collect()
    assert len(rows) == odd.count()
    by = {r["doc_id"]: r for r in rows}
    assert by[2]["component_id"] == 1 and by[3]["component_id"] == 3 and by[4]["n_shingles"] == 0
    assert by[6]["component_id"] == 5 and by[9]["n_shingles"] == 1 and by[None]["component_id"] is None
    kept = one_of_each(odd)
    assert kept.columns == odd.columns and {r["doc_id"] for r in kept.collect()} == {1, 3, 4, 5, 7, 8, 9, None}
    assert near_duplicates(odd.limit(0)).count() == 0


def test_prefixes_and_bounds():
    import numpy as np

    assert choose_prefix(10, np.ones(10)) == (1, 3)
    many, length = choose_prefix(100, np.full(100, 1000.0))
    assert many > 1 and length == 20 + many
    a, b = np.sort(np.random.default_rng(1).integers(0, 2**63, 400).astype(np.uint64)), np.sort(np.random.default_rng(2).integers(0, 2**63, 400).astype(np.uint64))
    assert may_link(histogram(a), histogram(a), 400, 400) and not may_link(histogram(a), histogram(b), 400, 400)


def test_components_of_links(spark):
    links = [(a, a + 1) for a in range(0, 50)] + [(100, 7), (200, 201), (202, 201), (5, 5)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {n: 0 for n in [*range(1, 51), 100]} | {201: 200, 202: 200}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def brute_words(rows, least):
    """Texts' words without later occurrences of any run of `least` words; the first one stays whole."""
    seen, out = {}, {}
    for i, t in sorted(rows):
        seq, gone = WORD.findall(t), set()
        for p in range(len(seq) - least + 1):
            origin = seen.setdefault(tuple(seq[p : p + least]), (i, p))
            if origin != (i, p):
                gone |= set(range(max(p, origin[1] + least) if origin[0] == i else p, p + least))
        out[i] = [w for p, w in enumerate(seq) if p not in gone]
    return out


def test_runs_inside_lines_are_deleted(spark):
    rng = random.Random(3)
    say = lambda n: " ".join(f"w{rng.randrange(5000)}" for _ in range(n))
    passage = say(60)
    one, two = f"{say(40)} {passage} {say(30)}", f"{say(7)}\n{say(20)} {passage} {say(25)}\n{say(5)}"
    half = passage.split(" ")
    three = say(9) + " " + " ".join(half[:25]) + "\n" + " ".join(half[25:])
    rows = [(1, one), (2, two), (3, three), (4, "a b " * 100), (5, f"{passage}\n"), (6, " ".join(half[:49]) + " end")]
    rows += [(10 + k, f"{say(rng.randrange(30))}\n  {' '.join(half[rng.randrange(8) :])} {say(rng.randrange(30))}") for k in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in dedup_runs(df).collect()}
    want = brute_words(rows, 50)
    assert {i: WORD.findall(r["text"]) for i, r in got.items()} == want
    assert got[2]["text"] == two.replace(passage + " ", "") and got[3]["text"] == three.split(" w" + half[0][1:])[0] and got[5]["text"] == ""
    assert all(r["n_words"] - r["n_removed"] == len(want[i]) for i, r in got.items())


def test_odd_rows_of_words(spark, odd):
    got = dedup_runs(odd)
    assert got.columns == [*odd.columns, "n_words", "n_removed"] and got.count() == odd.count()
    by = {r["n"]: r for r in got.collect()}
    assert by[3]["text"] is None and by[4]["text"] == "" and by[8]["text"] == "   \t\n " and by[10]["text"] == "one two"
    assert len(by[5]["text"].split()) == 977 + 49 and by[6]["text"] == "tail" or by[6]["n_removed"] > 29_000
    assert dedup_runs(odd.limit(0)).count() == 0


def test_runs_equal_brute_force(spark):
    """Copies with edits, passages shared by many texts and texts that repeat themselves, in few and in many words."""
    rng = random.Random(9)
    pool = [" ".join(rng.choice("abcdef") * rng.randint(1, 4) for _ in range(rng.randint(1, 25))) for _ in range(30)]
    rows = []
    for i in range(120):
        body = [rng.choice(pool) for _ in range(rng.randint(0, 12))]
        at = rng.randrange(len(pool) - 6)
        body[rng.randint(0, len(body)) :] = pool[at : at + rng.randint(2, 6)]
        if i > 60:
            body = rows[rng.randrange(i)][1].split(" ")
            for _ in range(rng.randint(0, 3)):
                body[rng.randrange(len(body))] = f"new{i}"
        rows.append((i, " ".join(body)))
    rows += [(200, "u v w " * 90), (201, "u v w " * 30 + "x " * 70)]
    got = {r["doc_id"]: WORD.findall(r["text"]) for r in dedup_runs(spark.createDataFrame(rows, "doc_id long, text string"), min_words=20).collect()}
    assert got == brute_words(rows, 20)


def test_runs_equal_sql(spark, documents):
    con = duckdb.connect()
    con.execute("CREATE VIEW documents AS SELECT * FROM '/root/testdata/sf0.001/documents.parquet'")
    want = sorted(con.execute(f"SELECT doc_id, n_words, n_removed, text FROM ({sql.RUN_DEDUP})").fetchall())
    got = sorted(tuple(r) for r in dedup_runs(documents.select("doc_id", "text")).select("doc_id", "n_words", "n_removed", "text").collect())
    assert got == want
