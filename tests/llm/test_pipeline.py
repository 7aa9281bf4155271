import random

import corpus_pipeline
from test_joins_and_lines import WORD, brute_components, brute_words
from tracewalk.llm.common import table, written
from tracewalk.llm.tokens import piece_tokenizer, tokenizer_path


def test_stages_keep_columns_and_clean_rows(spark):
    sf = "/root/testdata/sf0.001"
    docs = table(spark, sf, "documents")
    columns, sizes = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = written(stage(spark, docs, sf), "test")
        assert docs.columns == columns, name
        sizes.append(docs.count())
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] > 0.6 * sizes[0]
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert packed.select("doc_id").distinct().count() == docs.count()


def test_stages_on_odd_rows(spark, odd):
    docs = odd
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = written(stage(spark, docs, "/root/testdata/sf0.001"), "odd")
        assert docs.columns == odd.columns
    assert {r["doc_id"] for r in docs.collect()} >= {1, 7}
    empty = odd.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, empty, "/root/testdata/sf0.001")
        assert out.count() == 0
        empty = out if out.columns == odd.columns else empty


def test_run_equals_brute_force(spark, tmp_path):
    """Copies, near copies, shared passages, test items, other languages' noise and empty texts through all stages."""
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 8)))
    vocabulary = [word() for _ in range(4000)]
    say = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    items = [(k, say(20) + ". " + say(6) + ".") for k in range(5)]
    passage, rows = say(60), []
    for i in range(80):
        text = say(rng.randint(60, 200))
        if i % 7 == 1:
            text = rows[-1][1]
        elif i % 7 == 2:
            # words apart so far that no run of 50 is shared
            parts = rows[-2][1].split(" ")
            parts[10::45] = [word() for _ in parts[10::45]]
            text = " ".join(parts)
        elif i % 7 == 3:
            text = say(30) + " " + passage + "\n" + say(25)
        elif i % 13 == 4:
            text = say(40) + " " + items[i % 5][1] + " " + say(30)
        rows.append((i, text))
    rows += [(80, ""), (81, None), (82, "12 34")]
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars int").coalesce(2).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    kept = [(i, t) for i, t in rows if t and any(c.isalpha() for c in t)]
    cut = brute_words(kept, 50)
    kept = [(i, " ".join(cut[i])) for i, t in kept if cut[i]]
    component = brute_components(kept)
    kept = [(i, t) for i, t in kept if component[i][1] == i]
    holds = lambda t: any(" ".join(x.rstrip(".") for x in WORD.findall(text)) in " ".join(x.rstrip(".") for x in WORD.findall(t)) for _, text in items)
    want = {i: t for i, t in kept if not holds(t)}
    assert len(kept) - len(want) > 2 and len(rows) - len(kept) > 10
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {r["doc_id"] for r in got} == set(want)
    library = piece_tokenizer(tokenizer_path("byte_bpe_50k.json"), tokenizer_path("byte_bpe_50k.tiktoken")).library
    for i, text in want.items():
        mine = sorted((r["start"], r["length"], r["doc_tokens"]) for r in got if r["doc_id"] == i)
        assert mine[0][0] == 0 and sum(n for _, n, _ in mine) == mine[0][2]
        if "\n" not in dict(rows)[i]:  # cut texts keep their line breaks
            assert abs(mine[0][2] - len(library.encode(text, add_special_tokens=False).ids) - 1) <= 1
    fill = {}
    for r in got:
        fill[r["sequence_id"]] = fill.get(r["sequence_id"], 0) + r["length"]
    assert max(fill.values()) <= 1024
