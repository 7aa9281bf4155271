import random
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest

from tracewalk.llm.common import text_bytes
from tracewalk.llm.packing import difference, pack, pack_documents
from tracewalk.llm.tokens import count_tokens, piece_tokenizer, tokenizer_path


@pytest.fixture(scope="module")
def tokenizer():
    return piece_tokenizer(tokenizer_path("byte_bpe_50k.json"), tokenizer_path("byte_bpe_50k.tiktoken"))


def odd_texts():
    rng = random.Random(3)
    some = [" ", " ", "\n", "\t", "a", "B", "'s", "'", "1", "é", "日", "!", ".", "<|endoftext|>", "\u3000", "\u200b", "\x1d", "²", "①", "\u0301", "\U0001f600", "\xa0", "the", " of"]
    made = ["".join(rng.choice(some) for _ in range(rng.randint(1, 30))) for _ in range(3000)]
    return ["", "a  b", "x \n y", "  lead", " t ", "don't 're 12'ab", "<|endoftext|>a<|endoftext|>", "a" * 5000, " " * 300, *made]


def test_ids_equal_the_library(tokenizer):
    texts = odd_texts()
    count, ids = tokenizer.encode(*text_bytes(pa.array(texts)))
    want = [tokenizer.library.encode(t, add_special_tokens=False).ids for t in texts]
    assert count.tolist() == [len(w) for w in want]
    assert ids.tolist() == [i for w in want for i in w]
    again, none = tokenizer.encode(*text_bytes(pa.array(texts)), ids=False)
    assert again.tolist() == count.tolist() and none is None


def test_whole_tokens_are_proven(tokenizer):
    for raw, rank in list(tokenizer.whole.items())[::500]:
        assert tokenizer.library.encode(raw.decode(), add_special_tokens=False).ids == [rank]


def test_counts_of_odd_rows(odd, tokenizer):
    got = count_tokens(odd).collect()
    assert len(got) == odd.count()
    by = {r["doc_id"]: r for r in got}
    assert by[3]["n_tokens"] == by[4]["n_tokens"] == 0 and by[3]["n_bytes"] == 0
    assert by[5]["over_limit"] and not by[9]["over_limit"]
    assert count_tokens(odd.limit(0)).count() == 0


@pytest.mark.parametrize("k", [1, 2, 3, 7])
def test_differencing_keeps_every_item_once(k):
    rng = random.Random(k)
    sizes = [rng.randint(1, 1000) for _ in range(60)]
    windows = difference(sizes, k)
    assert sorted(i for w in windows for i in w) == list(range(60)) and len(windows) == k
    load = [sum(sizes[i] for i in w) for w in windows]
    assert max(load) - min(load) <= 60


def test_differencing_worked_example():
    assert sorted(sorted([8, 7, 6, 5, 4][i] for i in w) for w in difference([8, 7, 6, 5, 4], 2)) in ([[4, 5, 7], [6, 8]], [[4, 5, 6], [7, 8]], [[4, 6, 7], [5, 8]], [[4, 8], [5, 6, 7]])


@pytest.mark.parametrize("cut", [True, False])
def test_windows_hold_capacity(cut):
    rng = random.Random(1)
    sizes = [rng.randint(1, 1023) for _ in range(300)]
    windows = pack(sizes, 1024, cut)
    assert all(sum(n for *_, n in w) <= 1024 for w in windows)
    pieces = defaultdict(list)
    for w in windows:
        for i, at, n in w:
            pieces[i].append((at, n))
    for i, size in enumerate(sizes):
        at = 0
        for start, n in sorted(pieces[i]):
            assert start == at and n > 0
            at += n
        assert at == size
    if cut:
        assert len(windows) == -(-sum(sizes) // 1024)


def test_packing_round_trip(documents, odd, tokenizer):
    for df in (documents, odd.where("doc_id is not null").dropDuplicates(["doc_id"])):
        rows = pack_documents(df).collect()
        by_doc, by_sequence = defaultdict(list), defaultdict(list)
        for r in rows:
            by_doc[r["doc_id"]].append(r)
            by_sequence[r["sequence_id"]].append(r)
        for r in df.select("doc_id", "text").collect():
            ids = np.array([*tokenizer.library.encode(r["text"] or "", add_special_tokens=False).ids, 0], "<u4")
            at = 0
            for p in sorted(by_doc[r["doc_id"]], key=lambda p: p["start"]):
                assert p["start"] == at and p["doc_tokens"] == len(ids) and p["ids_crc32"] == zlib.crc32(ids[at : at + p["length"]].tobytes())
                at += p["length"]
            assert at == len(ids)
        for pieces in by_sequence.values():
            at = 0
            for p in sorted(pieces, key=lambda p: p["offset"]):
                assert p["offset"] == at
                at += p["length"]
            assert at <= 1024
    assert pack_documents(odd.limit(0)).count() == 0
