import numpy as np
import pyarrow as pa

from tracewalk.llm.common import run_hashes, span_hashes, text_bytes
from tracewalk.llm.ngram_join import near_duplicates
from tracewalk.llm.packing import pack_documents
from tracewalk.llm.tokens import count_tokens, piece_tokenizer, tokenizer_path


def alternating(n, a, b):
    """The Thue-Morse sequence, whose halves agree in every polynomial modulo a power of two."""
    return [(a, b)[bin(i).count("1") % 2] for i in range(n)]


def test_no_algebraic_collisions(spark):
    texts = []
    for n in (1024, 2048, 4096):
        for tail in ("", " end"):
            texts += ["x " + "".join(alternating(n, *ab)) + tail for ab in ("ab", "ba")]
    tokenizer = piece_tokenizer(tokenizer_path("byte_bpe_50k.json"), tokenizer_path("byte_bpe_50k.tiktoken"))
    want = [tokenizer.library.encode(t, add_special_tokens=False).ids for t in texts]
    count, ids = tokenizer.encode(*text_bytes(pa.array(texts)))
    assert count.tolist() == [len(w) for w in want] and ids.tolist() == [i for w in want for i in w]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    assert [r["n_tokens"] for r in count_tokens(df).orderBy("doc_id").collect()] == [len(w) for w in want]
    import zlib

    whole = {r["doc_id"]: r["ids_crc32"] for r in pack_documents(df, window=1 << 16).where("length = doc_tokens").collect()}
    assert whole == {i: zlib.crc32(np.array([*w, 0], "<u4").tobytes()) for i, w in enumerate(want) if i in whole} and whole
    assert {r["doc_id"]: r["component_id"] for r in near_duplicates(df).collect()} == {i: i for i in range(len(texts))}


def test_runs_of_hashed_words_keep_apart(spark):
    one, two = (" ".join(alternating(2048, *ab)) for ab in (("p", "q"), ("q", "p")))
    words = span_hashes(np.frombuffer(one.encode(), np.uint8), np.arange(0, 4095, 2), np.arange(1, 4096, 2))
    other = span_hashes(np.frombuffer(two.encode(), np.uint8), np.arange(0, 4095, 2), np.arange(1, 4096, 2))
    assert run_hashes(words, np.array([0]), np.array([2048])) != run_hashes(other, np.array([0]), np.array([2048]))
    both = np.concatenate([words, words])
    lengths = np.arange(1, 300)
    assert (run_hashes(both, np.zeros(299, int), lengths) == run_hashes(both, np.full(299, 2048), 2048 + lengths)).all()
    assert len(np.unique(run_hashes(both, np.zeros(299, int), lengths))) == 299


def test_spans_of_any_length_hash_by_content():
    rng = np.random.default_rng(1)
    data = np.concatenate([rng.integers(0, 256, 3000).astype(np.uint8)] * 2)
    start = rng.integers(0, 1500, 400)
    end = start + rng.integers(0, 1500, 400)
    assert (span_hashes(data, start, end) == span_hashes(data, start + 3000, end + 3000)).all()
    assert (span_hashes(data, start, end, 5) != span_hashes(data, start, end)).all()
    some = {bytes(data[a:b]) for a, b in zip(start, end, strict=True)}
    assert len(np.unique(span_hashes(data, start, end))) == len(some)
