"""Exact token counts and ids with a whole-token shortcut.

Pre-tokens that are vocabulary strings proven to encode alone as one token are counted directly; only the rest is
merged. A text is first cut before single spaces: in the pre-token pattern a space that precedes visible text always
opens a pre-token, so the pieces can be looked up one by one in a bounded cache. Texts where that cut isn't safe
(spaces next to other white space) go through the whole pattern, and texts with control characters that the two
regular-expression libraries may class differently go through the library itself.

A null text counts as empty; empty texts have no tokens. Special strings inside a text become their special token, as
the library does by default. Ties do not exist; repeated rows give repeated results; other columns are passed by.
"""

from __future__ import annotations

import base64
import json
import os
import re
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import _SPACE, kept, span_hashes, steps, text_batches, text_bytes

#: Slots of the piece table, ids that its pool holds before it starts anew, and ids of the longest piece it keeps.
SLOTS, POOL_IDS, LONG_PIECE = 1 << 19, 3_000_000, 64
_UNSAFE = re.compile(r" (?:\s|$)")
#: Characters that the libraries' white-space classes may treat differently.
_ODD = re.compile("[\x0b\x0c\x1c-\x1f\x85\xa0\u1680\u180e\u2000-\u200b\u2028\u2029\u202f\u205f\u3000\ufeff]")
#: First bytes of such characters: only texts that hold one of them are searched.
_FLAGGED = np.zeros(256, bool)
_FLAGGED[[0x0B, 0x0C, 0x1C, 0x1D, 0x1E, 0x1F, 0xC2, 0xE1, 0xE2, 0xE3, 0xEF]] = True


def tokenizer_path(name: str) -> str:
    from tracewalk import _tokenizer_assets

    return _tokenizer_assets.path(name)


class PieceTokenizer:
    """Ids of the byte-level BPE vocabulary in two files: the library's and the same ranks."""

    def __init__(self, json_path: str, rank_path: str):
        from tracewalk import _tokenizer_assets
        import regex
        import tiktoken

        self.json_path = json_path
        with open(json_path, encoding="utf-8") as file:
            self.special = {t["content"]: t["id"] for t in json.load(file)["added_tokens"]}
        with open(rank_path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.merge = tiktoken.Encoding("pieces", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.pretokens = regex.compile(_tokenizer_assets.PATTERN).findall
        self.split_special = re.compile("|".join(f"({re.escape(s)})" for s in self.special)) if self.special else None
        self.special_bytes = [s.encode() for s in self.special]
        self.id_bytes = np.zeros(max(ranks.values()) + 1, np.int64)
        for raw, rank in ranks.items():
            self.id_bytes[rank] = len(raw)
        self.whole = self.prove(ranks)
        self.reset()

    @cached_property
    def library(self):
        """The tokenizer library, loaded when the first text needs it."""
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        return Tokenizer.from_file(self.json_path)

    def prove(self, ranks: dict[bytes, int]) -> dict[bytes, int]:
        """Vocabulary strings that are one pre-token and encode alone as their own single token."""
        found = {}
        for raw, rank in ranks.items():
            try:
                text = raw.decode()
            except UnicodeDecodeError:
                continue
            if self.pretokens(text) == [text] and self.merge.encode_ordinary(text) == [rank]:
                found[raw] = rank
        return found

    def reset(self) -> None:
        """Piece table with the whole tokens alone."""
        self.key = [np.zeros(SLOTS, np.uint64), np.zeros(SLOTS, np.uint64)]
        self.at, self.size = np.zeros(SLOTS, np.int32), np.zeros(SLOTS, np.uint8)
        self.pool, self.used = np.zeros(POOL_IDS, np.uint32), 0
        data = np.frombuffer(b"".join(self.whole), np.uint8)
        end = np.cumsum([len(x) for x in self.whole])
        keys = self._keys(data, np.concatenate([[0], end[:-1]]), end)
        self._keep(keys, np.fromiter(self.whole.values(), np.uint32), np.ones(len(end), np.int64))

    @staticmethod
    def _keys(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Two independent 64-bit hashes of each span."""
        return span_hashes(data, start, end), span_hashes(data, start, end, 0x5851F42D4C957F2D)

    def _keep(self, keys: tuple[np.ndarray, np.ndarray], ids: np.ndarray, sizes: np.ndarray) -> None:
        if self.used + len(ids) > POOL_IDS:
            return
        self.pool[self.used : self.used + len(ids)] = ids
        slot = (keys[0] & np.uint64(SLOTS - 1)).astype(np.int64)
        start = self.used + np.cumsum(sizes) - sizes
        short = sizes <= LONG_PIECE
        slot, start, sizes = slot[short], start[short], sizes[short]
        for mine, new in zip(self.key, keys, strict=True):
            mine[slot] = new[short]
        self.at[slot], self.size[slot] = start, sizes
        self.used += len(ids)

    def _merged(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the spans, one after the other, and the number of each; every span opens a pre-token."""
        length = end - start
        stop = np.cumsum(length)
        joined = data[np.arange(stop[-1]) + np.repeat(start - stop + length, length)]
        ids = np.asarray(self.merge.encode_ordinary(joined.tobytes().decode()), np.uint32)
        upto = np.searchsorted(np.cumsum(self.id_bytes[ids]), stop, "right")
        return ids, np.diff(upto, prepend=0)

    def _library(self, text: str) -> np.ndarray:
        return np.asarray(self.library.encode(text, add_special_tokens=False).ids, np.uint32)

    def _slow(self, text: str) -> np.ndarray:
        """A text that can't be cut before its spaces."""
        if _ODD.search(text):
            return self._library(text)
        out, at = [], 0
        for m in self.split_special.finditer(text) if self.split_special else ():
            out += [*self.merge.encode_ordinary(text[at : m.start()]), self.special[m[0]]]
            at = m.end()
        return np.asarray(out + self.merge.encode_ordinary(text[at:]), np.uint32)

    def encode(self, data: np.ndarray, offsets: np.ndarray, ids: bool = True) -> tuple[np.ndarray, np.ndarray | None]:
        """Number of ids of each text in a UTF-8 buffer, and all the ids in order."""
        n, count = len(offsets) - 1, np.zeros(len(offsets) - 1, np.int64)
        if not len(data):
            return count, np.zeros(0, np.uint32)
        if self.used > POOL_IDS * 3 // 4:
            self.reset()
        space = data == 32
        nxt = np.append(_SPACE[data[1:]], True)
        nxt[offsets[1:][offsets[1:] > 0] - 1] = True
        cuts = np.flatnonzero(_FLAGGED[data] | (space & nxt))
        doubtful = set((np.searchsorted(offsets, cuts, "right") - 1).tolist())
        if raw := [s for s in self.special_bytes if s in (whole := data.tobytes())]:
            doubtful |= {int(np.searchsorted(offsets, m.start(), "right")) - 1 for s in raw for m in re.finditer(re.escape(s), whole)}
        slow: dict[int, np.ndarray] = {}
        for i in doubtful:
            text = data[offsets[i] : offsets[i + 1]].tobytes().decode()
            if _UNSAFE.search(text) or _ODD.search(text) or any(s in text for s in self.special):
                slow[i] = self._slow(text)
        opens = space.copy()
        opens[offsets[:-1][np.diff(offsets) > 0]] = True
        start = np.flatnonzero(opens)
        end = np.append(start[1:], len(data))
        text_of = np.searchsorted(offsets, start, "right") - 1
        if slow:
            fast = ~np.isin(text_of, np.fromiter(slow, np.int64))
            start, end, text_of = start[fast], end[fast], text_of[fast]
        keys = self._keys(data, start, end)
        slot = (keys[0] & np.uint64(SLOTS - 1)).astype(np.int64)
        hit = (self.key[0][slot] == keys[0]) & (self.key[1][slot] == keys[1])
        at, size = self.at[slot].astype(np.int64), self.size[slot].astype(np.int64)
        extra = np.zeros(0, np.uint32)
        if not hit.all():
            miss = np.flatnonzero(~hit)
            turn = np.lexsort((keys[1][miss], keys[0][miss]))
            sorted_keys = [k[miss[turn]] for k in keys]
            opens_new = np.append(True, (sorted_keys[0][1:] != sorted_keys[0][:-1]) | (sorted_keys[1][1:] != sorted_keys[1][:-1]))
            back = np.empty(len(miss), np.int64)
            back[turn] = np.cumsum(opens_new) - 1
            one = miss[turn[opens_new]]
            lead = data[start[one]] != 32
            got, sizes = [], np.zeros(len(one), np.int64)
            if (~lead).any():
                got_ids, sizes[~lead] = self._merged(data, start[one][~lead], end[one][~lead])
                got.append(got_ids)
            for k in np.flatnonzero(lead):
                got.append(np.asarray(self.merge.encode_ordinary(data[start[one[k]] : end[one[k]]].tobytes().decode()), np.uint32))
                sizes[k] = len(got[-1])
            order = np.concatenate([np.flatnonzero(~lead), np.flatnonzero(lead)])
            extra = np.concatenate(got)
            begin = np.zeros(len(one), np.int64)
            begin[order] = np.cumsum(sizes[order]) - sizes[order]
            at[miss], size[miss] = POOL_IDS + begin[back], sizes[back]
            self._keep((keys[0][one][order], keys[1][one][order]), extra, sizes[order])
        count += np.bincount(text_of, size, n).astype(np.int64)
        if not ids:
            for i, x in slow.items():
                count[i] = len(x)
            return count, None
        stop = np.cumsum(size)
        total = int(stop[-1]) if len(stop) else 0
        pick = np.arange(total) + np.repeat(at - stop + size, size)
        far = pick >= POOL_IDS
        out = self.pool[np.where(far, 0, pick)]
        out[far] = extra[pick[far] - POOL_IDS]
        if slow:
            parts, fast_at = [], np.append(0, np.cumsum(count))
            for i in range(n):
                parts.append(slow[i] if i in slow else out[fast_at[i] : fast_at[i + 1]])
            for i, x in slow.items():
                count[i] = len(x)
            out = np.concatenate(parts)
        return count, out


def piece_tokenizer(json_path: str, rank_path: str) -> PieceTokenizer:
    """One tokenizer for each worker process."""
    return kept(("pieces", json_path, rank_path), lambda: PieceTokenizer(json_path, rank_path))


def count_tokens(df: DataFrame, text: str = "text", keys: tuple[str, ...] = ("doc_id",), limit: int = 512, json_path: str | None = None, rank_path: str | None = None) -> DataFrame:
    """keys, n_bytes (UTF-8), n_tokens and over_limit (n_tokens > limit) for every row; narrow, no shuffle."""
    json_path, rank_path = json_path or tokenizer_path("byte_bpe_50k.json"), rank_path or tokenizer_path("byte_bpe_50k.tiktoken")
    text_batches(df.sparkSession)
    source = df.select(*keys, F.col(text).cast("string").alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = piece_tokenizer(json_path, rank_path)
        for batch in steps(batches, "__text", keep=True):
            data, offsets = text_bytes(batch.column(len(keys)))
            counts, _ = tokenizer.encode(data, offsets, ids=False)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keys)], pa.array(np.diff(offsets)), pa.array(counts), pa.array(counts > limit)], names=[*keys, "n_bytes", "n_tokens", "over_limit"])

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in source.schema.fields[: len(keys)])
    return source.mapInArrow(run, f"{schema}, n_bytes long, n_tokens long, over_limit boolean")
