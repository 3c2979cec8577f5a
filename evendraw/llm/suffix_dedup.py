"""Removal of repeated substrings by a hash-compared suffix sort.

Every byte covered by a string of ``SPAN`` bytes that also starts earlier goes.
The suffixes that are sorted are those at anchors: positions whose 24-byte gram has
the least hash among the grams of some ``SPAN``-byte string. The choice depends on
the string alone, so two equal strings hold anchors at equal places, and every
string holds one; a fortieth of all positions are anchors.

1. Anchors of whole texts, with a hash of the gram and one of the full context that
   strings around the anchor can reach. Equal contexts within a batch give one row.
2. By gram and context: all but the first of equal contexts are covered wholly. Grams
   with one context only are done. First members of grams with several contexts go on.
3. Their contexts' bytes are cut from the texts and the suffixes at their anchors
   sorted: prefix polynomial hashes and binary search give the common extension of
   two suffixes, and with it their order, in a mergesort over all runs at once. Common
   extensions of neighbours are compared with the bytes; if a hash lied, the sort is
   repeated with another base. The same is done leftwards. Strings with equal left
   and right classes are equal, and all but the earliest are repeats.
4. A gram with very many contexts is not sorted in one task: its strings are
   hashed and grouped, counted before the shuffle, which gives the same covers.
5. Covers merge per document.

Matches never cross documents. Order is by doc_id, then start. Equal full contexts
are recognised by 128 bits of hash.

Cases: null counts as empty; texts shorter than SPAN keep all bytes; rows that
repeat an id are ordered by id, then a hash of the text, and rows equal in both are
one place, neither earlier than the other; null ids come first; an empty table gives
an empty result; extra columns are dropped.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import Workspace, ship

SPAN, GRAM = 100, 24
WIDTH = SPAN - GRAM + 1  # grams of a string
PIECE, MARGIN = 1 << 19, 512
#: Contexts of one gram that one task may sort: about 2 KB of work space each.
HOT_CONTEXTS = 40_000
SORT_ROWS = 8_000

ship(__name__)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


class Rolling:
    """Polynomial hashes of substrings of a buffer, from prefix sums modulo 2^64."""

    def __init__(self, seed: int):
        g = np.random.default_rng(seed)
        self.values = g.integers(1, 2**63, 256, dtype=np.uint64)
        base = int(g.integers(2**40, 2**62)) * 8 + 5
        self.base, self.inverse = base % 2**64, pow(base, -1, 2**64)
        self.powers = self.inverses = np.ones(1, np.uint64)

    def _grow(self, n: int) -> None:
        while len(self.powers) < n:
            k = len(self.powers)
            step, back = np.uint64(pow(self.base, k, 2**64)), np.uint64(pow(self.inverse, k, 2**64))
            self.powers = np.concatenate((self.powers, self.powers * step))
            self.inverses = np.concatenate((self.inverses, self.inverses * back))

    def prefixes(self, buf: np.ndarray) -> np.ndarray:
        self._grow(len(buf) + 1)
        out = np.zeros(len(buf) + 1, np.uint64)
        np.cumsum(self.values[buf] * self.powers[: len(buf)], out=out[1:])
        return out

    def spans(self, sums: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return _mix((sums[b] - sums[a]) * self.inverses[a])


def _slide(op, x: np.ndarray, w: int) -> np.ndarray:
    """op over every window of w elements."""
    span = 1
    while span * 2 <= w:
        x = op(x[:-span], x[span:])
        span *= 2
    return op(x[: len(x) - (w - span)], x[w - span :]) if span < w else x


def anchors_in(buf: np.ndarray, breaks: np.ndarray, roll: Rolling) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(positions, gram hashes, prefix sums) of a buffer of texts laid end to end;
    breaks are the texts' ends. Grams over an end are none."""
    sums = roll.prefixes(buf)
    n = len(buf) - GRAM + 1
    if n < WIDTH:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), sums
    h = _mix((sums[GRAM:] - sums[:-GRAM]) * roll.inverses[:n])
    v = (h >> np.uint64(32)).astype(np.uint32)
    for e in breaks:
        v[max(0, e - GRAM + 1) : e] = 0xFFFFFFFF
    low = _slide(np.minimum, v, WIDTH)
    pad = np.zeros(WIDTH - 1, np.uint32)
    at = np.flatnonzero((_slide(np.maximum, np.concatenate((pad, low, pad)), WIDTH) == v) & (v != 0xFFFFFFFF))
    return at, h[at], sums


def _slices(batches, rows: int):
    """Smaller views of the batches, so that few texts are Python objects at once."""
    for batch in batches:
        for i in range(0, batch.num_rows, rows):
            yield batch.slice(i, rows)


def _pieces(batches):
    """(keys, buffer, and for each piece: its text's key, length, first byte's place
    in the text, place in the buffer, kept range in the text), about PIECE bytes at once."""
    held, size = [], 0
    for batch in _slices(batches, 500):
        for key, text in zip(batch.column("okey").to_pylist(), batch.column("text").to_pylist(), strict=True):
            n = len(text)
            if n < SPAN:
                continue
            for lo in range(0, n, PIECE):
                a, b = max(0, lo - MARGIN), min(n, lo + PIECE + MARGIN)
                held.append((key, n, a, text[a:b], lo, min(n, lo + PIECE)))
                size += b - a
                if size >= PIECE:
                    yield held
                    held, size = [], 0
    if held:
        yield held


def _anchor_rows(batches):
    roll, wide = Rolling(11), Rolling(12)
    for held in _pieces(batches):
        size = np.array([len(p[3]) for p in held], np.int64)
        begin = np.concatenate(([0], np.cumsum(size)))
        buf = np.frombuffer(b"".join(p[3] for p in held), np.uint8)
        at, gram, _ = anchors_in(buf, begin[1:], roll)
        of = np.searchsorted(begin, at, side="right") - 1
        column = lambda i, held=held: np.array([p[i] for p in held], np.int64)
        first, total, lo, hi = column(2)[of], column(1)[of], column(4)[of], column(5)[of]
        pos = at - begin[of] + first
        ok = (pos >= lo) & (pos < hi)
        at, gram, of, pos, first, total = at[ok], gram[ok], of[ok], pos[ok], first[ok], total[ok]
        left, right = np.minimum(pos, WIDTH - 1), np.minimum(total - pos, SPAN)
        sums = wide.prefixes(buf)
        ctx = wide.spans(sums, at - left, at + right) ^ _mix((left * 1024 + right).astype(np.uint64))
        key = column(0)[of]
        order = np.lexsort((pos, key, gram, ctx))
        c, g = ctx[order], gram[order]
        again = np.concatenate(([False], (c[1:] == c[:-1]) & (g[1:] == g[:-1]))) if len(order) else np.zeros(0, bool)
        # rows of one place do not cover each other
        head = np.maximum.accumulate(np.where(again, 0, np.arange(len(order)))) if len(order) else order
        at_head = (key[order] == key[order][head]) & (pos[order] == pos[order][head])
        covered, sent = order[again & ~at_head], order[~again]
        n, m = len(sent), len(covered)
        deal = np.concatenate((gram[sent], _mix(key[covered].astype(np.uint64)))).view(np.int64)
        both = np.concatenate((sent, covered))
        yield pa.RecordBatch.from_arrays(
            [pa.array(deal), pa.array(np.concatenate((ctx[sent].view(np.int64), np.zeros(m, np.int64)))), pa.array(key[both]), pa.array(pos[both].astype(np.int32)), pa.array(np.concatenate((np.zeros(n, bool), np.ones(m, bool))))],
            ["gram", "ctx", "okey", "pos", "covered"],
        )


def _class_rows(batches):
    """Anchors sorted by gram, context and place -> covers (kind 0) and the first member
    of each context (kind 1). Only the last context's first member is carried along."""
    last = (0, 0, 0, 0, False)
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        gram, ctx, key, pos, covered = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(5))
        new = np.ones(n, bool)
        new[1:] = (gram[1:] != gram[:-1]) | (ctx[1:] != ctx[:-1]) | covered[:-1]
        goes_on = last[4] and not covered[0] and (gram[0], ctx[0]) == last[:2]
        new[0] = not goes_on
        head = np.maximum.accumulate(np.where(new, np.arange(n), -1))
        hkey, hpos = np.where(head < 0, last[2], key[head]), np.where(head < 0, last[3], pos[head])
        cover = covered | ~new & ((key != hkey) | (pos != hpos))
        rows = np.concatenate((np.flatnonzero(cover), np.flatnonzero(new & ~covered)))
        kind = np.zeros(len(rows), np.int8)
        kind[int(cover.sum()) :] = 1
        last = (gram[-1], ctx[-1], hkey[-1], hpos[-1], not covered[-1])
        yield pa.RecordBatch.from_arrays([pa.array(kind), pa.array(key[rows]), pa.array(pos[rows]), pa.array(gram[rows])], ["kind", "okey", "pos", "gram"])


def _context_rows(batches):
    """(gram, okey, pos, left bytes, right bytes) for the wanted anchors of texts."""
    for batch in _slices(batches, 500):
        out = ([], [], [], [], [])
        for key, text, spots in zip(batch.column("okey").to_pylist(), batch.column("text").to_pylist(), batch.column("spots").to_pylist(), strict=True):
            for s in spots:
                p = s["pos"]
                for column, x in zip(out, (s["gram"], key, p, text[max(0, p - WIDTH + 1) : p], text[p : p + SPAN]), strict=True):
                    column.append(x)
        yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int32()), pa.array(out[3], pa.binary()), pa.array(out[4], pa.binary())], ["gram", "okey", "pos", "lft", "rgt"])


def suffix_sort(mat: np.ndarray, lens: np.ndarray, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """(order, common) of the rows of a byte matrix, zero beyond their lengths;
    common[i] is the common extension of the i-th row in order and the one before."""
    m, depth = mat.shape
    for attempt in range(seed, seed + 32):
        roll = Rolling(100 + attempt)
        roll._grow(depth + 1)
        sums = np.zeros((m, depth + 1), np.uint64)
        for j in range(depth):  # column by column, so that no second table of this size is made
            sums[:, j + 1] = sums[:, j] + roll.values[mat[:, j]] * roll.powers[j]
        flat = sums.ravel()

        def common(a, b, flat=flat):
            lo, hi = np.zeros(len(a), np.int64), np.minimum(lens[a], lens[b])
            a0, b0 = a * (depth + 1), b * (depth + 1)
            for _ in range(int(depth).bit_length()):
                mid = (lo + hi + 1) >> 1
                eq = flat[a0 + mid] == flat[b0 + mid]
                lo, hi = np.where(eq, mid, lo), np.where(eq, hi, np.maximum(mid - 1, lo))
            return lo

        def less(a, b):
            n = common(a, b)
            la, lb = n < lens[a], n < lens[b]
            x = np.where(la, mat[a, np.minimum(n, depth - 1)].astype(np.int16), -1)
            y = np.where(lb, mat[b, np.minimum(n, depth - 1)].astype(np.int16), -1)
            return (x < y) | ((x == y) & (a < b))

        order = np.arange(m)
        width = 1
        while width < m:
            run = np.arange(m) // (2 * width)
            begin = run * 2 * width
            middle, end = np.minimum(begin + width, m), np.minimum(begin + 2 * width, m)
            left = np.flatnonzero(np.arange(m) < middle)
            lo, hi = middle[left].copy(), end[left].copy()
            mine = order[left]
            while True:  # how many of the right run come before each of the left run
                todo = np.flatnonzero(lo < hi)
                if not len(todo):
                    break
                mid = (lo[todo] + hi[todo]) >> 1
                before = less(order[mid], mine[todo])
                lo[todo] = np.where(before, mid + 1, lo[todo])
                hi[todo] = np.where(before, hi[todo], mid)
            target = left + lo - middle[left]
            merged = np.empty(m, order.dtype)
            taken = np.zeros(m, bool)
            taken[target] = True
            merged[target] = mine
            right = np.ones(m, bool)
            right[left] = False
            merged[~taken] = order[right]
            order, width = merged, 2 * width
        a, b = order[:-1], order[1:]
        shared = common(a, b)
        differ = mat[a] != mat[b]
        real = np.minimum(np.where(differ.any(1), differ.argmax(1), depth), np.minimum(lens[a], lens[b])) if m > 1 else shared
        if np.array_equal(shared, real):
            return order, np.concatenate(([0], shared))
    raise RuntimeError("no base separates the suffixes")


def _matrix(rows: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    lens = np.array([len(r) for r in rows], np.int64)
    mat = np.zeros((len(rows), width), np.uint8)
    flat = np.frombuffer(b"".join(rows), np.uint8)
    r = np.repeat(np.arange(len(rows)), lens)
    mat[r, np.arange(len(flat)) - np.repeat(np.cumsum(lens) - lens, lens)] = flat
    return mat, lens


def repeats(key: np.ndarray, pos: np.ndarray, left: list[bytes], right: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, start, end): for each context that has strings starting earlier in
    another context, the bytes they cover. left holds the bytes before the anchors."""
    m = len(key)
    rmat, rlen = _matrix(right, SPAN)
    lmat, llen = _matrix([x[::-1] for x in left], WIDTH - 1)
    rorder, rcommon = suffix_sort(rmat, rlen)
    lorder, lcommon = suffix_sort(lmat, llen)
    place = np.lexsort((pos, key))
    rank = np.empty(m, np.int64)
    fresh = np.concatenate(([0], np.cumsum((key[place][1:] != key[place][:-1]) | (pos[place][1:] != pos[place][:-1])))) if m else place
    rank[place] = fresh
    low, high = np.full(m, SPAN, np.int64), np.full(m, -1, np.int64)
    rcls, lcls = np.empty(m, np.int64), np.empty(m, np.int64)
    for n in range(WIDTH):  # strings with n bytes before the anchor
        rcls[rorder] = np.cumsum(rcommon < SPAN - n)
        lcls[lorder] = np.cumsum(lcommon < n) if n else 0
        ok = np.flatnonzero((llen >= n) & (rlen >= SPAN - n))
        if len(ok) < 2:
            continue
        sizes = np.bincount(rcls[ok], minlength=m + 1)
        ok = ok[sizes[rcls[ok]] > 1]
        if len(ok) < 2:
            continue
        cls = rcls[ok] * np.int64(m + 1) + lcls[ok]
        by = np.lexsort((rank[ok], cls))
        c = cls[by]
        new = np.concatenate(([True], c[1:] != c[:-1]))
        lead = rank[ok][by][np.flatnonzero(new)[np.cumsum(new) - 1]]
        later = ok[by[rank[ok][by] > lead]]
        high[later] = n
        low[later] = np.minimum(low[later], n)
    rows = np.flatnonzero(high >= 0)
    return rows, pos[rows] - high[rows], pos[rows] - low[rows] + SPAN


def _repeat_rows(batches):
    """One partition of contexts sorted by gram -> covers, some grams at a time."""
    gram, key, pos, left, right = [], [], [], [], []

    def cut(n):
        rows, a, b = repeats(np.array(key[:n], np.int64), np.array(pos[:n], np.int64), left[:n], right[:n])
        out = pa.RecordBatch.from_arrays([pa.array(np.array(key[:n], np.int64)[rows]), pa.array(a), pa.array(b)], ["okey", "s", "e"])
        for x in (gram, key, pos, left, right):
            del x[:n]
        return out

    for batch in batches:
        for x, name in zip((gram, key, pos, left, right), ("gram", "okey", "pos", "lft", "rgt"), strict=True):
            x += batch.column(name).to_pylist()
        if len(gram) >= SORT_ROWS:
            n = len(gram)
            while n and gram[n - 1] == gram[-1]:  # the last gram may go on
                n -= 1
            if n:
                yield cut(n)
    if gram:
        yield cut(len(gram))


def _window_rows(batches):
    """Contexts of hot grams -> a row for each string around the anchor."""
    one, two = Rolling(21), Rolling(22)
    for batch in batches:
        for i in range(batch.num_rows):
            left, right = batch.column("lft")[i].as_py(), batch.column("rgt")[i].as_py()
            pos, key = batch.column("pos")[i].as_py(), batch.column("okey")[i].as_py()
            buf = np.frombuffer(left + right, np.uint8)
            a = np.arange(0, len(buf) - SPAN + 1)
            a = a[(a <= len(left)) & (a + SPAN >= len(left) + GRAM)]
            if len(a):
                hashes = [r.spans(r.prefixes(buf), a, a + SPAN).view(np.int64) for r in (one, two)]
                yield pa.RecordBatch.from_arrays([pa.array(hashes[0]), pa.array(hashes[1]), pa.array(np.full(len(a), key)), pa.array((pos - len(left) + a).astype(np.int64))], ["h1", "h2", "okey", "s"])


def merge_covers(n: int, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        b = min(b, n)
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        elif a < b:
            out.append([a, b])
    return [(a, b) for a, b in out]


def _kept_rows(batches):
    for batch in _slices(batches, 1000):
        n_bytes, n_removed, n_spans, sha = [], [], [], []
        for text, covers in zip(batch.column("text").to_pylist(), batch.column("covers").to_pylist(), strict=True):
            runs = merge_covers(len(text), [(c["s"], c["e"]) for c in covers or ()])
            kept, at = [], 0
            for a, b in runs:
                kept.append(text[at:a])
                at = b
            kept.append(text[at:])
            n_bytes.append(len(text))
            n_removed.append(sum(b - a for a, b in runs))
            n_spans.append(len(runs))
            sha.append(hashlib.sha256(b"".join(kept)).hexdigest())
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n_bytes, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(n_spans, pa.int64()), pa.array(sha, pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def covers(texts: DataFrame, ws: Workspace) -> DataFrame:
    """texts (okey, text as bytes) -> (okey, s, e): bytes to remove, overlapping."""
    parts = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    found = texts.select("okey", "text").mapInArrow(_anchor_rows, "gram long, ctx long, okey long, pos int, covered boolean")
    # dealt by gram and context, so that a gram with any number of contexts meets in no task
    placed = found.repartition(parts, "gram", "ctx").sortWithinPartitions("covered", "gram", "ctx", "okey", "pos")
    classes = ws.put("classes", placed.mapInArrow(_class_rows, "kind byte, okey long, pos int, gram long"))
    firsts = classes.filter("kind = 1").select("okey", "pos", "gram")
    several = firsts.groupBy("gram").agg(F.count(F.lit(1)).alias("c")).filter("c > 1")
    spread = ws.put("spread", firsts.join(several, "gram").select("okey", "pos", "gram", F.when(F.col("c") > HOT_CONTEXTS, 2).otherwise(1).alias("kind")))
    whole = classes.filter("kind = 0").select("okey", F.greatest(F.col("pos") - (WIDTH - 1), F.lit(0)).cast("long").alias("s"), (F.col("pos") + SPAN).cast("long").alias("e"))

    def contexts(kind: int) -> DataFrame:
        spots = spread.filter(F.col("kind") == kind).groupBy("okey").agg(F.collect_list(F.struct("pos", "gram")).alias("spots"))
        return texts.join(spots, "okey").mapInArrow(_context_rows, "gram long, okey long, pos int, lft binary, rgt binary")

    some = contexts(1).repartition(parts, "gram").sortWithinPartitions("gram").mapInArrow(_repeat_rows, "okey long, s long, e long")
    out = whole.unionByName(some)
    if not spread.filter("kind = 2").isEmpty():
        rows = contexts(2).mapInArrow(_window_rows, "h1 long, h2 long, okey long, s long")
        first = rows.groupBy("h1", "h2").agg(F.min(F.struct("okey", "s")).alias("f"), F.count(F.lit(1)).alias("c")).filter("c > 1").select("h1", "h2", F.col("f.okey").alias("fk"), F.col("f.s").alias("fs"))
        later = rows.join(first, ["h1", "h2"]).filter("okey > fk or okey = fk and s > fs")
        out = out.unionByName(later.groupBy("okey", "s").agg(F.lit(1)).select("okey", "s", (F.col("s") + SPAN).alias("e")))
    return out


def removals(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    ws = Workspace(docs.sparkSession)
    body = F.coalesce(F.col(text_col), F.lit(""))
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), body.cast("binary").alias("text"), F.xxhash64(body).alias("th"))
    if docs.groupBy(F.col(id_col).cast("long").alias("k")).count().filter("k is null or count > 1").isEmpty():
        texts = texts.withColumn("okey", F.coalesce("doc_id", F.lit(0)))  # there are no nulls, and the column says so
    else:  # places by (id, text hash): dense numbers in that order, written before use
        keys = texts.select(F.coalesce("doc_id", F.lit(-(2**63))).alias("k"), "th").distinct().orderBy("k", "th")
        keys = ws.put("keys", keys.withColumn("okey", F.monotonically_increasing_id()))
        texts = texts.withColumn("k", F.coalesce("doc_id", F.lit(-(2**63)))).join(keys, ["k", "th"])
    # both joins below take these columns by okey, so one exchange of the texts serves both
    texts = texts.select("okey", "doc_id", "text")
    per_text = covers(texts, ws).groupBy("okey").agg(F.collect_list(F.struct("s", "e")).alias("covers"))
    joined = texts.join(per_text, "okey", "left").select("doc_id", "text", "covers")
    return joined.mapInArrow(_kept_rows, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
