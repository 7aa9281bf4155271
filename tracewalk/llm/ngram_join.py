"""N-gram Jaccard join with adaptive multi-match prefixes.

A document is its set of distinct 5-word shingles; two link when 100 * intersection >= 80 * union. Equal sets are folded into
one representative first. Shingles follow one global order: rare ones by hash, then frequent ones by the frequency tier of their cell in
a sketch of fixed size. A document with n shingles must share at least t = ceil(0.8 n) of them with any partner, so
that among its first n - t + l shingles there are l common ones. Each document chooses its own l: where heavy
shingles make the plain prefix costly by estimate, the prefix is lengthened and as many more matches are asked for. Pairs need the
smaller l of both.

Postings meet by shingle and carry their place in the order. For two sets of n and m shingles an intersection of at least
need = 4/9 (n + m) is asked for, so that their first l common shingles lie at place n - need + l - 1 or before in the one and m - need + l - 1 or
before in the other: each pair has its own, shorter prefix, and a text with many shingles of its own meets hardly anyone, however large
the group that it varies. First every document is matched with one list head, the least document of a list (of a part of it, where the
list is hot), that it shares most with; verified links contract into components. What is left are lists whose documents
lie in several components; documents without any possible partner in another component are put aside there, and the others matched. Pairs
inside a component can't change a result, so copies are never paired with each other.
Candidates are screened by histograms of their hashes, an upper bound of what they can share, and then verified
exactly, on whole sets, both in blocks of bounded size around one document.

Null and empty texts have no shingles, link with nothing and form their own component. Rows with a null id get a null component. Rows
that share an id count as one document. Fewer than five words form one shingle. Ties can't arise: components are least ids.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.llm.common import bounded, light, lookup, mix, shingles, steps, text_bytes, words, written
from tracewalk.llm.components import components

WORDS, PERCENT = 5, 80
#: Slice of shingles counted at once, occurrences from which a shingle's cell counts, and cells of the frequency sketch (one byte each).
SLICE, OFTEN, SKETCH_BITS = 1_000_000, 4, 22
MAX_MATCHES, BLOCK_ROWS, BROADCAST_ROWS = 4, 64, 500_000
#: Estimated documents of a shingle that one part of its list takes, and blocks that one row of a document's sends names.
PART_DOCS, SENDS = 1 << 13, 1000
#: Size bands for each doubling, by which partners are looked up.
BANDS = 32
#: Rounds in which documents try members of their lists' first components, and how many each time; what they leave is matched in full.
CONTRACTIONS, TRIES = 1, 3


def sets(data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every text."""
    word, _, _, at = words(data, offsets)
    every, cut = shingles(word, at, WORDS)
    out = []
    for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
        s = np.sort(every[a:b])
        out.append(s[np.append(True, s[1:] != s[:-1])] if len(s) > 1 else s)
    return out


def overlap_needed(n: int) -> int:
    return -(-n * PERCENT // 100)


def _source(df: DataFrame, text: str, key: str) -> DataFrame:
    return df.select(F.col(key).cast("long").alias("doc"), F.col(text).cast("string").alias("__text"))


def signatures(source: DataFrame) -> DataFrame:
    """doc, n_shingles and two hashes of the set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            found = sets(*text_bytes(batch.column(1)))
            one = np.array([s.sum() if len(s) else 0 for s in found], np.uint64)
            two = np.array([mix(s + np.uint64(0x5851F42D4C957F2D)).sum() if len(s) else 0 for s in found], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(s) for s in found], pa.int64()), pa.array(one.view(np.int64)), pa.array(two.view(np.int64))], names=["doc", "n_shingles", "one", "two"])

    return source.mapInArrow(run, "doc long, n_shingles long, one long, two long")


def frequency_sketch(source: DataFrame) -> np.ndarray:
    """Frequency tier (twice the logarithm of the count) of every cell of hashed shingles, 0 for rare ones; 2^SKETCH_BITS bytes at any size.

    Two counts meet in it: exact ones of the shingles that come first by hash in any document, where plain prefixes
    and their extensions lie, and those of shingles that a slice of the corpus holds twice or more. The order of shingles is a
    function of the sketch and the hash alone, the same for each document, so that shared cells cost time but no links.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, size = [], 0

        def counted(parts: list[np.ndarray], least: int) -> pa.RecordBatch:
            every = np.sort(np.concatenate(parts))
            first = np.flatnonzero(np.append(True, every[1:] != every[:-1])[: len(every)])
            n = np.diff(first, append=len(every))
            some = n >= least
            return pa.RecordBatch.from_arrays([pa.array(every[first][some].view(np.int64)), pa.array(n[some]), pa.array(np.full(int(some.sum()), least, np.int8))], names=["token", "n", "kind"])

        for batch in steps(batches, "__text"):
            found = [s for s in sets(*text_bytes(batch.column(1))) if len(s)]
            if not found:
                continue
            yield counted([s[: len(s) * 3 // 10 + 2] for s in found], 1)
            kept += [s[len(s) * 3 // 10 + 2 :] for s in found]
            size += sum(map(len, kept[-len(found) :]))
            if size > SLICE:
                yield counted(kept, 2)
                kept, size = [], 0
        if kept:
            yield counted(kept, 2)

    seen = source.mapInArrow(count, "token long, n long, kind byte").groupBy("token").agg(F.sum("n").alias("n"), F.max("kind").alias("kind")).where((F.col("n") >= OFTEN) | (F.col("kind") == 2))
    cell = F.col("token").bitwiseAND((1 << SKETCH_BITS) - 1)
    cells = seen.groupBy(cell.alias("cell")).agg(F.max("n").alias("n"))
    rows = cells.select(F.col("cell").cast("int").alias("cell"), F.least(F.floor(2 * F.log2("n")), F.lit(63)).cast("byte").alias("tier")).where("tier > 0").toArrow()
    sketch = np.zeros(1 << SKETCH_BITS, np.uint8)
    sketch[rows.column("cell").to_numpy()] = rows.column("tier").to_numpy()
    return sketch


def choose_prefix(n: int, cost: np.ndarray) -> tuple[int, int]:
    """Matches l and prefix length of a document whose ordered shingles have these estimated list lengths."""
    t = overlap_needed(n)
    base = n - t
    upto = np.cumsum(cost[: base + MAX_MATCHES])
    best = min(range(1, min(MAX_MATCHES, t) + 1), key=lambda m: (upto[base + m - 1] / m**2, m)) if upto[-1] > len(upto) else 1
    return best, base + best


def postings(source: DataFrame, sketch: np.ndarray) -> DataFrame:
    """token, part, doc, n (set size), l (matches asked for) and place of every document's adaptive prefix.

    The list of a shingle that the sketch takes for hot is dealt into parts of about PART_DOCS documents; others have part -1.
    """
    shared = source.sparkSession.sparkContext.broadcast(sketch)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tiers = shared.value
        cost_of = 2 ** (np.arange(64) / 2)
        parts_of = np.ceil(cost_of / PART_DOCS).astype(np.int64)
        for batch in steps(batches, "__text"):
            docs, size, matches, tokens, part, length = [], [], [], [], [], []
            for doc, s in zip(batch.column(0).to_pylist(), sets(*text_bytes(batch.column(1))), strict=True):
                if doc is None or not len(s):
                    continue
                tier = tiers[(s & np.uint64((1 << SKETCH_BITS) - 1)).astype(np.int64)]
                turn = np.argsort((s >> np.uint64(6)) | (tier.astype(np.uint64) << np.uint64(58)), kind="stable")
                m, k = choose_prefix(len(s), cost_of[tier[turn]])
                tokens.append(s[turn[:k]])
                parts = parts_of[tier[turn[:k]]]
                part.append(np.where(parts > 1, (doc * 0x9E3779B1 & 0x7FFFFFFF) % parts, -1))
                docs.append(doc)
                size.append(len(s))
                matches.append(m)
                length.append(len(tokens[-1]))
            if docs:
                wide = lambda x, kind: pa.array(np.repeat(np.array(x, kind), length))
                place = np.concatenate([np.arange(k, dtype=np.int32) for k in length])
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(tokens).view(np.int64)), pa.array(np.concatenate(part).astype(np.int32)), wide(docs, np.int64), wide(size, np.int32), wide(matches, np.int8), pa.array(place)], names=["token", "part", "doc", "n", "l", "place"])

    return source.mapInArrow(run, "token long, part int, doc long, n int, l byte, place int")


def histogram(s: np.ndarray) -> bytes:
    """Shingles of the set in each of a power of two of hash ranges, about half as many ranges as shingles."""
    bits = min(max(int(len(s)).bit_length() - 1, 6), 14)
    return np.minimum(np.bincount((s >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits), 255).astype(np.uint8).tobytes()


def may_link(one: bytes, two: bytes, n: int, m: int) -> bool:
    """Whether two sets of n and m shingles with these histograms can share enough: in each range they share the smaller count at most."""
    a, b = np.frombuffer(one, np.uint8).astype(np.int64), np.frombuffer(two, np.uint8).astype(np.int64)
    if a.max(initial=0) == 255 or b.max(initial=0) == 255:
        return True
    size = min(len(a), len(b))
    most = int(np.minimum(a.reshape(size, -1).sum(1), b.reshape(size, -1).sum(1)).sum())
    return 100 * most >= PERCENT * (n + m - most)


def link(one: bytes, two: bytes, n: int, m: int) -> bool:
    both = np.sort(np.concatenate([np.frombuffer(one, np.uint64), np.frombuffer(two, np.uint64)]))
    same = int(np.count_nonzero(both[1:] == both[:-1]))
    return 100 * same >= PERCENT * (n + m - same)


def verified(pairs: DataFrame, source: DataFrame) -> DataFrame:
    """The pairs (a, b) that link: those whose small histograms allow it are compared exactly, on whole sets."""
    screened = compared(pairs, source, histogram, may_link)
    return compared(screened, source, lambda s: s.tobytes(), link)


def compared(pairs: DataFrame, source: DataFrame, encode: Callable[[np.ndarray], bytes], test: Callable[[bytes, bytes, int, int], bool]) -> DataFrame:
    """The pairs (a, b) that pass a test of their encoded sets, in blocks of bounded size around b."""
    pairs = written(pairs.select("a", "b"), "pairs")
    salts = lambda rows, of: F.ceil(F.col(rows) / of).cast("int")
    blocks = written(pairs.groupBy("b").agg(F.count("*").alias("n")).select("b", salts("n", BLOCK_ROWS).alias("salts")), "blocks")
    spread = pairs.groupBy("a").agg(F.count("*").alias("n")).select("a", salts("n", SENDS).alias("rows"))
    own = blocks.select(F.col("b").alias("doc"), F.col("b").alias("block"), F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.lit(0).alias("role")).withColumn("row", F.floor(F.col("salt") / SENDS).cast("int"))
    other = pairs.join(blocks, "b").join(spread, "a").select(F.col("a").alias("doc"), F.col("b").alias("block"), F.pmod(F.xxhash64("a"), F.col("salts")).cast("int").alias("salt"), F.lit(1).alias("role"), F.pmod(F.xxhash64("b"), F.col("rows")).cast("int").alias("row"))
    sends = own.unionByName(other).groupBy("doc", "row").agg(F.collect_list(F.struct("block", "salt", "role")).alias("sends")).drop("row")
    sends = written(sends, "sends")
    kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.binary())

    def record(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["block", "salt", "role", "doc", "n", "code"])

    def fan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            rows = []
            for doc, sends_, s in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), sets(*text_bytes(batch.column(1))), strict=True):
                code = encode(s)
                for x in sends_:
                    rows.append((x["block"], x["salt"], x["role"], doc, len(s), code))
                    if len(rows) >= 512:
                        yield record(rows)
                        rows = []
            if rows:
                yield record(rows)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, head, size = None, b"", 0
        for batch in batches:
            a, b = [], []
            for block, salt, role, doc, n, code in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if role == 0:
                    at, head, size = (block, salt), code, n
                elif at == (block, salt) and test(head, code, size, n):
                    a.append(doc)
                    b.append(block)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    texts = source.join(light(sends, 1 + 2 * F.size("sends"), 4 * BROADCAST_ROWS), "doc").select("doc", "__text", "sends")
    rows = texts.mapInArrow(fan, "block long, salt int, role int, doc long, n int, code binary")
    n = max(int(source.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)
    return rows.repartition(n, "block", "salt").sortWithinPartitions("block", "salt", "role").mapInArrow(compare, "a long, b long")


def near_duplicates(df: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key, n_shingles, component_id and set_id (least id with an equal set) of every row."""
    source = _source(df, text, key)
    marked = written(signatures(source), "sets")
    classes = written(marked.where("n_shingles > 0 and doc is not null").groupBy("one", "two").agg(F.min("doc").alias("set_id")), "classes")
    distinct = source.join(bounded(classes.select(F.col("set_id").alias("doc")).distinct(), BROADCAST_ROWS), "doc", "left_semi")
    links = candidate_links(distinct)
    roots = components(links)
    member = marked.join(classes, ["one", "two"], "left")
    member = member.join(roots.withColumnRenamed("node", "set_id"), "set_id", "left")
    linked = (F.col("n_shingles") > 0) & F.col("doc").isNotNull()
    return member.select(F.col("doc").cast(df.schema[key].dataType).alias(key), "n_shingles", F.when(linked, F.coalesce("root", "set_id", "doc")).otherwise(F.col("doc")).alias("component_id"), F.when(linked, F.coalesce("set_id", "doc")).otherwise(F.col("doc")).alias("set_id"))


def needed(n: Column, m: Column) -> Column:
    """Least intersection of linked sets of n and m shingles."""
    return F.ceil(F.lit(PERCENT) * (n + m) / (100 + PERCENT))


def largest(n: Column, l: Column, place: Column) -> Column:
    """Largest set with which one of n shingles can link if a shingle at this place is among the first l common ones."""
    return F.floor(F.lit(100 + PERCENT) * (n - place + l - 1) / PERCENT) - n


def meets(a: str, b: str) -> Column:
    """Whether two postings of a shingle, with n, l and place after these prefixes, can be among the first common ones of a linked pair."""
    col = lambda side, name: F.col(side + name)
    l = F.least(col(a, "l"), col(b, "l"))
    fits = F.least(col(a, "n"), col(b, "n")) * 100 >= F.greatest(col(a, "n"), col(b, "n")) * PERCENT
    return fits & (col(b, "n") <= largest(col(a, "n"), l, col(a, "place"))) & (col(a, "n") <= largest(col(b, "n"), l, col(b, "place")))


def partnered(mixed: DataFrame) -> DataFrame:
    """The postings of mixed lists (with token, part, doc, n, l, place, root) that may meet one of another component.

    For each list and band of set sizes, the two components with the widest reach stand for all; the summary is aggregated before
    it is shuffled, and a list's summary has BANDS rows for each doubling of the set size at most.
    """
    reach = largest(F.col("n"), F.col("l"), F.col("place"))
    band = F.floor(F.log2("n") * BANDS).cast("int")
    one = mixed.withColumns({"band": band, "reach": reach}).groupBy("token", "band", "root").agg(F.max("reach").alias("reach"), F.min("n").alias("least"), F.count("*").alias("rows"))
    one = written(one, "reaches")
    best = one.groupBy("token", "band").agg(F.max(F.struct("reach", "root")).alias("first"), F.min("least").alias("least"), F.sum("rows").alias("rows"))
    second = one.join(best, ["token", "band"]).where(F.col("root") != F.col("first.root")).groupBy("token", "band").agg(F.max("reach").alias("second"))
    bands = best.join(second, ["token", "band"], "left").select("token", F.struct("band", "least", F.col("first.reach").alias("reach"), F.col("first.root").alias("root"), "second").alias("b"), "rows")
    found = written(bands.groupBy("token").agg(F.collect_list("b").alias("bands"), F.sum("rows").alias("rows")), "bands")
    other = lambda b: F.when(b["root"] != F.col("root"), b["reach"]).otherwise(b["second"])
    some = F.exists("bands", lambda b: (b["least"] <= F.col("reach")) & (other(b) >= F.col("n")))
    return lookup(mixed.withColumn("reach", reach), found, ["token"], "rows").where(some).select(*mixed.columns)


def mixed_lists(lists: DataFrame, links: DataFrame) -> DataFrame:
    """Postings of the lists that hold several components of the links, with each one's root and the least root of its part."""
    roots = components(links).withColumnRenamed("node", "doc")
    placed = lists.select("token", "part", "doc", "n", "l", "place").join(bounded(roots, BROADCAST_ROWS), "doc", "left").withColumn("root", F.coalesce("root", "doc"))
    placed = written(placed, "placed")
    several = placed.groupBy("token").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.count("*").alias("rows")).where("low != high").select("token", "low", "rows")
    mixed = written(lookup(placed, written(several, "several"), ["token"], "rows"), "mixed")
    return written(partnered(mixed), "partnered")


def candidate_links(source: DataFrame) -> DataFrame:
    """Verified links (a, b) between documents with different sets; they connect all that any links connect."""
    by = Window.partitionBy("token", "part")
    hub = F.min(F.struct("doc", "n", "l", "place")).over(by)
    lists = postings(source, frequency_sketch(source)).withColumns({"many": F.count("*").over(by), "hub": hub}).where("many > 1 or part >= 0")
    lists = written(lists.select("token", "part", "doc", "n", "l", "place", *(F.col(f"hub.{c}").alias(f"hub_{c}") for c in ("doc", "n", "l", "place"))), "postings")
    # every document with the list head that it shares most with
    first = lists.where("doc != hub_doc").where(meets("", "hub_"))
    first = first.groupBy(F.col("doc").alias("a"), F.col("hub_doc").alias("b")).agg(F.count("*").alias("shared"), F.least(F.min("l"), F.min("hub_l")).alias("l"))
    first = first.where("shared >= l").groupBy("a").agg(F.max(F.struct("shared", -F.col("b"))).alias("best")).select("a", (-F.col("best.col2")).alias("b"))
    links = written(verified(first, source), "links")
    for turn in range(CONTRACTIONS):
        # documents outside the list's first component try some of its members, another one in each list
        mixed = mixed_lists(lists, links)
        drawn = F.min(F.when(F.col("root") == F.col("low"), F.struct(F.xxhash64("doc", "token", F.lit(turn)).alias("h"), "doc", "n", "l", "place")))
        drawn = mixed.groupBy("token").agg(drawn.alias("m"), F.count("*").alias("rows")).where("m is not null").select("token", "rows", *(F.col(f"m.{c}").alias(f"m_{c}") for c in ("doc", "n", "l", "place")))
        tries = lookup(mixed.where("root != low"), written(drawn, "drawn"), ["token"], "rows").where(meets("", "m_"))
        tries = tries.groupBy(F.col("doc").alias("a"), F.col("m_doc").alias("b")).agg(F.count("*").alias("shared"))
        rank = Window.partitionBy("a").orderBy(F.desc("shared"), F.xxhash64("a", "b"))
        tries = tries.withColumn("r", F.row_number().over(rank)).where(F.col("r") <= TRIES)
        links = written(links.unionByName(verified(tries, source)), "links")
    # what is left: all pairs between components that can meet
    mixed = mixed_lists(lists, links)
    left = mixed.select("token", *(F.col(c).alias(f"a_{c}") for c in ("doc", "n", "l", "place", "root")))
    right = mixed.select("token", *(F.col(c).alias(f"b_{c}") for c in ("doc", "n", "l", "place", "root")))
    second = left.join(right, "token").where((F.col("a_doc") > F.col("b_doc")) & (F.col("a_root") != F.col("b_root")) & meets("a_", "b_"))
    second = second.groupBy(F.col("a_doc").alias("a"), F.col("b_doc").alias("b")).agg(F.count("*").alias("shared"), F.least(F.min("a_l"), F.min("b_l")).alias("l")).where("shared >= l")
    return written(links.unionByName(verified(second, source)), "all-links")


def one_of_each(df: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """df without the documents that are not the least of their component; columns stay."""
    pair = df.select(F.col(f"`{key}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    gone = written(near_duplicates(pair).where(F.col("component_id") != F.col("doc_id").cast("long")).select("doc_id").distinct(), "gone")
    gone = bounded(gone, BROADCAST_ROWS)
    return df.join(gone, df[key] == gone["doc_id"], "left_anti")
