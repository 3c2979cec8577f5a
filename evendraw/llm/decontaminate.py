"""Benchmark decontamination with an FM-index per training shard.

A shard is about a quarter of a million words of whole documents. Its words become symbols: the
benchmark's vocabulary, and one separator for every other word. Runs of benchmark
words shorter than the shortest phrase cannot hold one and are left out. The shard's
suffixes are sorted by prefix doubling; the transform before them goes into a wavelet
matrix, and all test phrases are searched backwards at once through its ranks.
Occurrences are located by walking back to sampled suffix positions, and their
words merge into removal spans. Shards are independent, nothing is shuffled.

The phrases are broadcast in blocks of items of at most ``BLOCK_CHARS`` characters;
a larger benchmark is searched block by block and the blocks' findings are merged.

Cases: null texts have no words, and neither index nor findings; an item without
words has no phrase; documents that repeat are rows of their own; empty documents
or an empty benchmark give zero hits; extra columns pass through ``removed`` and are
dropped by ``contamination``.
"""

from __future__ import annotations

import hashlib
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import Workspace, lean, ship

WINDOW = 10
SHARD_WORDS = 250_000
#: Rows that are worked on at once; larger batches are cut.
ROWS = 1_000
#: A block's phrases take up to 40 bytes a character while they are made.
BLOCK_CHARS = 8_000_000
SAMPLE = 8

ship(__name__)

#: Bytes of words (digits, letters, all non-ASCII), A-Z folded; the rest is space.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


class Phrases:
    """Distinct windows as symbol arrays by length, and the items of each."""

    def __init__(self, items: list[tuple[str, bytes]], window: int = WINDOW):
        self.vocab: dict[bytes, int] = {}
        owners: dict[tuple[int, ...], set[str]] = {}
        for item, text in items:
            ids = [self.vocab.setdefault(w, len(self.vocab) + 1) for w in text.translate(FOLD).split()]
            for i in range(max(1, len(ids) - window + 1) if ids else 0):
                owners.setdefault(tuple(ids[i : i + window]), set()).add(item)
        self.owners = [sorted(s) for s in owners.values()]
        self.by_len: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        keys = list(owners)
        for n in {len(k) for k in keys}:
            which = np.array([i for i, k in enumerate(keys) if len(k) == n], np.int64)
            self.by_len[n] = (np.array([keys[i] for i in which], np.int64), which)
        self.shortest = min(self.by_len, default=0)


def suffix_order(symbols: np.ndarray) -> np.ndarray:
    """Suffix array by prefix doubling; a separator (0) ends every comparison, as
    each counts as a symbol of its own."""
    n = len(symbols)
    ends = np.flatnonzero(symbols == 0)
    start = symbols.astype(np.int64) + len(ends)
    start[ends] = np.arange(len(ends))
    _, rank = np.unique(start, return_inverse=True)
    step = 1
    while True:
        nxt = np.zeros(n, np.int64)
        nxt[: n - step] = rank[step:] + 1 if step < n else 0
        key = rank * np.int64(n + 1) + nxt
        order = np.argsort(key, kind="stable")
        held = key[order]
        fresh = np.concatenate(([0], np.cumsum(held[1:] != held[:-1])))
        rank = np.empty(n, np.int64)
        rank[order] = fresh
        step *= 2
        if n == 0 or fresh[-1] == n - 1 or step >= n:
            return order


class FMIndex:
    def __init__(self, symbols: np.ndarray, sigma: int):
        n = len(symbols)
        order = suffix_order(symbols)
        last = symbols[order - 1]  # the symbol before each suffix, in suffix order
        self.before = np.concatenate(([0], np.cumsum(np.bincount(symbols, minlength=sigma + 1))))
        self.n, self.bits = n, max(1, int(sigma).bit_length())
        self.planes = []
        row = last
        for b in reversed(range(self.bits)):
            bit = (row >> b) & 1
            ones = np.concatenate((np.zeros(1, np.int32), np.cumsum(bit, dtype=np.int32)))  # a shard has fewer than 2**31 words
            self.planes.append((b, ones, n - int(ones[-1])))
            row = np.concatenate((row[bit == 0], row[bit == 1]))
        starts = np.concatenate(([True], symbols[:-1] == 0))[order] if n else np.zeros(0, bool)
        self.sampled = (order % SAMPLE == 0) | starts  # a walk back never crosses a separator
        self.place = np.where(self.sampled, order, -1)
        self.first: list[int] = [0] * (sigma + 1)

    def rank(self, c: np.ndarray, i: np.ndarray) -> np.ndarray:
        """Occurrences of symbol c among the first i of the transform."""
        lo = np.zeros_like(i)
        for b, ones, zeros in self.planes:
            up = ((c >> b) & 1).astype(bool)
            lo, i = np.where(up, zeros + ones[lo], lo - ones[lo]), np.where(up, zeros + ones[i], i - ones[i])
        return i - lo

    def symbol(self, i: np.ndarray) -> np.ndarray:
        c = np.zeros_like(i)
        for b, ones, zeros in self.planes:
            bit = ones[i + 1] - ones[i]
            c |= bit << b
            i = np.where(bit == 1, zeros + ones[i], i - ones[i])
        return c

    def search(self, phrases: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        lo, hi = np.zeros(len(phrases), np.int64), np.full(len(phrases), self.n, np.int64)
        for j in reversed(range(phrases.shape[1])):
            c = phrases[:, j]
            lo, hi = self.before[c] + self.rank(c, lo), self.before[c] + self.rank(c, hi)
        return lo, hi

    def locate(self, rows: np.ndarray) -> np.ndarray:
        rows, steps = rows.copy(), np.zeros(len(rows), np.int64)
        todo = np.flatnonzero(~self.sampled[rows])
        while len(todo):
            c = self.symbol(rows[todo])
            rows[todo] = self.before[c] + self.rank(c, rows[todo])
            steps[todo] += 1
            todo = todo[~self.sampled[rows[todo]]]
        return self.place[rows] + steps


def occurrences(words: np.ndarray, phrases: Phrases) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(word position, length, phrase number) of every phrase in a shard's symbols,
    in which 0 separates."""
    none = (np.zeros(0, np.int64),) * 3
    if not phrases.by_len or not len(words):
        return none
    known = np.concatenate(([0], (words > 0).astype(np.int8), [0]))
    edge = np.diff(known)
    starts, stops = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    long = stops - starts >= phrases.shortest
    starts, stops = starts[long], stops[long]
    if not len(starts):
        return none
    size = stops - starts + 1  # with one separator after each run
    total = int(size.sum())
    origin = np.repeat(starts - np.concatenate(([0], np.cumsum(size)[:-1])), size) + np.arange(total)
    symbols = words[np.minimum(origin, len(words) - 1)].astype(np.int64)
    symbols[np.cumsum(size) - 1] = 0
    index = FMIndex(symbols, len(phrases.vocab))
    found = []
    for n, (rows, which) in phrases.by_len.items():
        lo, hi = index.search(rows)
        count = np.maximum(hi - lo, 0)
        at = np.repeat(lo - np.concatenate(([0], np.cumsum(count)[:-1])), count) + np.arange(int(count.sum()))
        found.append((origin[index.locate(at)], np.full(len(at), n, np.int64), np.repeat(which, count)))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def shard_hits(docs: list[np.ndarray], phrases: Phrases) -> list[tuple[np.ndarray, set[str]]]:
    """For each document of a shard, given as symbols, its hit mask and items."""
    size = np.array([len(d) + 1 for d in docs], np.int64)
    begin = np.concatenate(([0], np.cumsum(size)))
    words = np.zeros(int(begin[-1]), np.int32)
    for d, b in zip(docs, begin, strict=False):
        words[b : b + len(d)] = d
    at, n, phrase = occurrences(words, phrases)
    cover = np.zeros(len(words) + 1, np.int64)
    np.add.at(cover, at, 1)
    np.add.at(cover, at + n, -1)
    hit = np.cumsum(cover[:-1]) > 0
    of = np.searchsorted(begin, at, side="right") - 1
    items: dict[int, set[str]] = {}
    if len(of):
        for d, p in np.unique(np.stack([of, phrase], 1), axis=0).tolist():
            items.setdefault(d, set()).update(phrases.owners[p])
    return [(hit[begin[i] : begin[i] + len(d)], items.get(i, set())) for i, d in enumerate(docs)]


def _shards(batches, phrases: Phrases, column: str, shard_words: int):
    """(batch, hits of its rows). A shard ends with the document that fills it, wherever
    that is in a batch, so a task's memory does not depend on the batches' size."""
    get, held, hits, docs, words = phrases.vocab.get, [], [], [], 0
    for batch in (b.slice(i, ROWS) for b in batches for i in range(0, b.num_rows, ROWS)):
        held.append(batch)
        for t in batch.column(column).cast(pa.binary()):
            w = (t.as_py() or b"").translate(FOLD).split()
            docs.append(np.fromiter(map(get, w, repeat(0)), np.int32, len(w)))
            words += len(w)
            if words >= shard_words:
                hits += shard_hits(docs, phrases)
                docs, words = [], 0
        while held and held[0].num_rows <= len(hits):
            first = held.pop(0)
            yield first, hits[: first.num_rows]
            del hits[: first.num_rows]
    hits += shard_hits(docs, phrases) if docs else []
    for batch in held:
        yield batch, hits[: batch.num_rows]
        del hits[: batch.num_rows]


def removal_spans(text: bytes, hit: np.ndarray) -> list[tuple[int, int]]:
    """Byte spans of maximal runs of hit words."""
    folded = np.frombuffer(text.translate(FOLD), np.uint8) != 32
    edge = np.diff(np.concatenate(([0], folded.astype(np.int8), [0])))
    starts, stops = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    runs = np.diff(np.concatenate(([0], hit.astype(np.int8), [0])))
    return [(int(starts[a]), int(stops[b - 1])) for a, b in zip(np.flatnonzero(runs == 1), np.flatnonzero(runs == -1), strict=True)]


def benchmark_blocks(benchmark: DataFrame, block_chars: int = BLOCK_CHARS, item_col: str = "item_id", text_col: str = "text") -> list[list[tuple[str, bytes]]]:
    """The test items in blocks of bounded size; the benchmark is a fixed table that
    does not grow with the corpus, and it is streamed to the driver."""
    blocks, chars = [[]], 0
    rows = benchmark.select(F.coalesce(F.col(item_col).cast("string"), F.lit("null")).alias("i"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    for r in rows.toLocalIterator():
        if chars + len(r.t) > block_chars and blocks[-1]:
            blocks.append([])
            chars = 0
        blocks[-1].append((r.i, r.t.encode()))
        chars += len(r.t)
    return blocks


def contamination(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", id_col: str = "doc_id", window: int = WINDOW, block_chars: int = BLOCK_CHARS, shard_words: int = SHARD_WORDS) -> DataFrame:
    """One row per row of docs: doc_id, n_words, n_hit, n_items, items_sha256,
    contaminated."""
    blocks = benchmark_blocks(benchmark, block_chars)
    named = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    spark = docs.sparkSession
    if len(blocks) == 1:
        sent = spark.sparkContext.broadcast(Phrases(blocks[0], window))

        def rows(batches):
            for batch, hits in _shards(batches, sent.value, "text", shard_words):
                digest = [hashlib.sha256(",".join(sorted(items)).encode()).hexdigest() for _, items in hits]
                n_hit = [int(h.sum()) for h, _ in hits]
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id"), pa.array([len(h) for h, _ in hits], pa.int64()), pa.array(n_hit, pa.int64()), pa.array([len(i) for _, i in hits], pa.int64()), pa.array(digest, pa.string()), pa.array([x > 0 for x in n_hit], pa.bool_())],
                    ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
                )

        return named.mapInArrow(lean(rows), "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean")
    # more blocks than one: each is searched in turn, and a row's runs of hit words and items meet by its key
    ws = Workspace(spark)
    keyed = ws.put("keyed", named.withColumn("rid", F.monotonically_increasing_id()))
    parts = None
    for i, block in enumerate(blocks):
        sent = spark.sparkContext.broadcast(Phrases(block, window))

        def found(batches, sent=sent):
            for batch, hits in _shards(batches, sent.value, "text", shard_words):
                yield pa.RecordBatch.from_arrays(
                    [batch.column("rid"), pa.array([len(h) for h, _ in hits], pa.int64()), pa.array([np.flatnonzero(h).tolist() for h, _ in hits], pa.list_(pa.int64())), pa.array([sorted(s) for _, s in hits], pa.list_(pa.string()))],
                    ["rid", "n_words", "at", "items"],
                )

        part = ws.put(f"block{i}", keyed.select("rid", "text").mapInArrow(lean(found), "rid long, n_words long, at array<long>, items array<string>"))
        parts = part if parts is None else parts.unionByName(part)
    merged = parts.groupBy("rid").agg(F.max("n_words").alias("n_words"), F.array_distinct(F.flatten(F.collect_list("at"))).alias("at"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    return keyed.select("rid", "doc_id").join(merged, "rid").select(
        "doc_id", "n_words", F.size("at").cast("long").alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.size("at") > 0).alias("contaminated"),
    )


def removed(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", window: int = WINDOW, shard_words: int = SHARD_WORDS, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """docs with the removal spans cut out of the texts, columns as before; texts
    without hits, nulls too, stay as they are. Of a benchmark of several blocks the hit
    words of all blocks, found on the input, meet by the row's key and are cut once."""
    blocks = benchmark_blocks(benchmark, block_chars)
    spark = docs.sparkSession

    def cut(batch, found):
        """The batch without the removal spans of found, (place, hit words) of its rows."""
        if not found:
            return batch
        texts = batch.column(text_col).cast(pa.binary()).to_pylist()
        for i, hit in found:
            left, at = [], 0
            for a, b in removal_spans(texts[i], hit):
                left.append(texts[i][at:a])
                at = b
            texts[i] = b"".join([*left, texts[i][at:]])
        where = batch.schema.get_field_index(text_col)
        return batch.set_column(where, batch.schema.field(where), pa.array(texts, pa.binary()).cast(batch.schema.field(where).type))

    if len(blocks) == 1:
        sent = spark.sparkContext.broadcast(Phrases(blocks[0], window))

        def rows(batches):
            for batch, hits in _shards(batches, sent.value, text_col, shard_words):
                yield cut(batch, [(i, hit) for i, (hit, items) in enumerate(hits) if items])

        return docs.mapInArrow(lean(rows), docs.schema)
    ws = Workspace(spark)
    keyed = ws.put("keyed", docs.withColumn("__rid", F.monotonically_increasing_id()))
    parts = None
    for i, block in enumerate(blocks):
        sent = spark.sparkContext.broadcast(Phrases(block, window))

        def found(batches, sent=sent):
            for batch, hits in _shards(batches, sent.value, text_col, shard_words):
                at = [k for k, (_, items) in enumerate(hits) if items]
                yield pa.RecordBatch.from_arrays(
                    [batch.column("__rid").take(pa.array(at, pa.int64())), pa.array([len(hits[k][0]) for k in at], pa.int64()), pa.array([np.flatnonzero(hits[k][0]).tolist() for k in at], pa.list_(pa.int64()))],
                    ["__rid", "__n", "__at"],
                )

        part = ws.put(f"block{i}", keyed.select("__rid", text_col).mapInArrow(lean(found), "__rid long, __n long, __at array<long>"))
        parts = part if parts is None else parts.unionByName(part)
    merged = parts.groupBy("__rid").agg(F.max("__n").alias("__n"), F.array_distinct(F.flatten(F.collect_list("__at"))).alias("__at"))

    def cut_all(batches):
        for batch in batches:
            hits = []
            for i, (n, at) in enumerate(zip(batch.column("__n").to_pylist(), batch.column("__at").to_pylist(), strict=True)):
                if n is not None:
                    hit = np.zeros(n, bool)
                    hit[at] = True
                    hits.append((i, hit))
            yield cut(batch.select(docs_columns), hits)

    docs_columns = docs.columns
    return keyed.join(merged, "__rid", "left").mapInArrow(lean(cut_all), docs.schema)
