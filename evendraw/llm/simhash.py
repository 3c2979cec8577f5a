"""SimHash near-dedup over covering locality-sensitive hashing.

Fingerprint: each of a document's 3-word shingles votes with the bits of its
64-bit hash. Search: every bit position gets a nonzero vector of radius + 1 bits,
and each nonzero vector v gives one table, whose mask keeps the positions with odd
inner product with v. The positions in which a pair within the radius differs span
fewer dimensions than there are, so some v is orthogonal to all of them, and the
pair collides in v's table: 7 tables for radius 2, no pair missed.

Equal fingerprints are one node. Tables are grouped on (table, masked bits);
buckets of up to ``PAIR_BUCKET`` nodes compare their nodes in an equi-join. The
nodes of larger buckets are linked without comparing pairs: two fingerprints
differ in at most 2 bits exactly if they share a centre within 1 bit, a centre
has at most 65 nodes around it, and each node links to the least of them. Both ways
are exact, and the work follows the number of nodes, not of pairs. Components come
from alternating star contractions over written edge tables.

``near_groups`` links by fingerprints alone. ``similar_groups`` links all texts whose
sets of five-word shingles have a Jaccard similarity of 0.8 or more as well, by an exact
join of sets; no candidate is capped. Texts with equal sets are one class. A set's
shingles are put in a fixed order, common ones last, and its first n - ceil(0.8 n) + 1
go to lists, one a shingle: two similar sets meet in the list of the first shingle they
share. In a list, pairs of different components whose lengths and places allow the
similarity are candidates; whole sets decide. A first round tries neighbours only, so
that a family of near copies becomes one component before the second tries all pairs of
different components. The order comes from counts over all texts, in a sketch of
``SKETCH`` cells (8 MB); it decides the work, not the result. A shingle whose cell holds
``LIST_ROWS`` more than cells usually do gets a list for each pair of blocks of texts.

Cases: null and empty texts, and texts of blanks only, have fingerprint zero and
are linked like any other; repeated rows and ids are separate rows; a component
without any id gets null; an empty table gives an empty result; extra columns are
ignored. ``links`` has radius 2 only, as the centre rule needs it. Shingles are
64-bit hashes, classes 128-bit hashes of the sets.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .suffix_dedup import Rolling
from .workspace import Workspace, lean, ship

SHINGLE_WORDS = 3
RADIUS = 2
PAIR_BUCKET = 16
SEED = 42
#: Edges that a task holds at once.
EDGES = 1 << 18
#: Bytes of text and shingles worked on at once.
PORTION, VOTES = 1 << 20, 1 << 17

#: The join of sets: words of a shingle, least similarity, cells of the sketch that gives
#: the order, rows of a list before it is dealt to blocks.
SIMILAR_WORDS, SIMILARITY = 5, 0.8
SKETCH = 1 << 20
LIST_ROWS = 4096
#: Bits that bound from below how far two sets differ.
PARITY = 256
PAIRS_AT_ONCE = 1 << 17
WANTED_BITS = 1 << 22
SLACK = 1e-9

ship(__name__)


class Words:
    """The words of some texts in one buffer, lower-cased and blank-joined, a line a
    text. n: words of each text."""

    def __init__(self, texts: list[bytes]):
        # lower() of bytes knows A-Z only, and split() exactly the blanks 0x09-0x0D and 0x20
        self.flat = b"".join([b" ".join(t.lower().split()) + b"\n" for t in texts])
        self.buf = np.frombuffer(self.flat, np.uint8)
        stop = np.flatnonzero((self.buf == 32) | (self.buf == 10))
        begin = np.concatenate((np.zeros(1, np.int64), stop[:-1] + 1))
        real = stop > begin  # an empty line holds no word
        self.begin, self.stop = begin[real], stop[real]
        self.n = np.diff(np.searchsorted(self.stop, np.flatnonzero(self.buf == 10), side="right"), prepend=0)

    def shingles(self, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(first byte, byte after the last) of each shingle of k words, and shingles a
        text; a text of fewer words is one shingle."""
        many = np.where(self.n > 0, np.maximum(self.n - k + 1, 1), 0)
        upto = np.cumsum(self.n)
        first = np.arange(many.sum()) + np.repeat(upto - self.n - (np.cumsum(many) - many), many)
        last = np.minimum(first + k - 1, np.repeat(upto, many) - 1)
        return self.begin[first], self.stop[last], many


# The primes of XXH64.
P1, P2, P3, P4, P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turn(x: np.ndarray, bits: int) -> np.ndarray:
    return (x << np.uint64(bits)) | (x >> np.uint64(64 - bits))


def xxh64(words: Words, a: np.ndarray, b: np.ndarray, seed: int = SEED) -> np.ndarray:
    """XXH64 of the byte strings [a, b) of the buffer: those below 32 bytes all at
    once, the others one by one."""
    size = b - a
    padded = np.concatenate((words.buf, np.zeros(8, np.uint8)))
    eights, fours = np.ndarray(len(words.buf), "<u8", padded, strides=(1,)), np.ndarray(len(words.buf), "<u4", padded, strides=(1,))
    h = np.uint64(seed) + P5 + size.astype(np.uint64)
    at, short = a.copy(), size < 32
    for _ in range(3):
        on = np.flatnonzero(short & (b - at >= 8))
        h[on] = _turn(h[on] ^ (_turn(eights[at[on]] * P2, 31) * P1), 27) * P1 + P4
        at[on] += 8
    on = np.flatnonzero(short & (b - at >= 4))
    h[on] = _turn(h[on] ^ (fours[at[on]].astype(np.uint64) * P1), 23) * P2 + P3
    at[on] += 4
    for _ in range(3):
        on = np.flatnonzero(short & (b > at))
        h[on] = _turn(h[on] ^ (words.buf[at[on]].astype(np.uint64) * P5), 11) * P1
        at[on] += 1
    h = (h ^ (h >> np.uint64(33))) * P2
    h = (h ^ (h >> np.uint64(29))) * P3
    h ^= h >> np.uint64(32)
    for i in np.flatnonzero(~short).tolist():
        h[i] = xxhash.xxh64_intdigest(words.flat[a[i] : b[i]], seed)
    return h


def portions(texts: list, size: int = PORTION):
    """Consecutive parts of a list of texts with about so many bytes each."""
    part, held = [], 0
    for t in texts:
        part.append(t or b"")
        held += len(part[-1])
        if held >= size:
            yield part
            part, held = [], 0
    if part:
        yield part


def bites(batches):
    """Slices of the batches with about PORTION bytes of text each."""
    for batch in batches:
        size = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        part = np.cumsum(size) // PORTION
        edges = [0, *(np.flatnonzero(part[1:] != part[:-1]) + 1).tolist(), batch.num_rows]
        for i, j in zip(edges[:-1], edges[1:], strict=True):
            yield batch.slice(i, j - i)


def fingerprints(texts: list, k: int = SHINGLE_WORDS) -> np.ndarray:
    """Unsigned 64-bit fingerprints of UTF-8 texts."""
    out = [np.zeros(0, np.uint64)]
    for part in portions(texts):
        words = Words(part)
        a, b, many = words.shingles(k)
        ones = np.zeros((len(part), 64), np.int64)
        text = np.repeat(np.arange(len(part)), many)
        for i in range(0, len(a), VOTES):
            bits = np.unpackbits(xxh64(words, a[i : i + VOTES], b[i : i + VOTES]).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            of = text[i : i + VOTES]
            head = np.flatnonzero(np.concatenate(([True], of[1:] != of[:-1])))
            lone = np.concatenate([np.arange(x, y, 255) for x, y in zip(head, [*head[1:], len(of)], strict=True)])  # byte sums stay below 256
            np.add.at(ones, of[lone], np.add.reduceat(bits, lone, axis=0, dtype=np.uint8))
        out.append(np.packbits(2 * ones > many[:, None], axis=1, bitorder="little").view(np.uint64)[:, 0])
    return np.concatenate(out)


def _fingerprints(batches):
    for batch in bites(batches):
        out = fingerprints(batch.column("text").cast(pa.binary()).to_pylist())
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out.view(np.int64))], ["doc_id", "fp"])


def masks(radius: int = RADIUS, bits: int = 64) -> list[int]:
    """The covering tables' masks, as signed 64-bit integers. Where there are vectors
    enough, all positions get one of those outside one hyperplane: then every table
    keeps half of the bits (the one that would keep all is left out, as no two
    different fingerprints meet there)."""
    size, apart = 2 ** (radius + 1) - 1, 2**radius >= bits
    out = []
    for v in range(1, size + 1):
        m = sum(1 << i for i in range(bits) if bin((2**radius + i if apart else 1 + i % size) & v).count("1") % 2)
        if m != (1 << bits) - 1:
            out.append(m - (1 << 64) if m >> 63 else m)
    return out


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def links(nodes: DataFrame, pair_bucket: int = PAIR_BUCKET, ws: Workspace | None = None) -> DataFrame:
    """(a, b) edges among distinct fingerprints fp whose closure is that of all
    pairs within 2 bits."""
    ws = ws or Workspace(nodes.sparkSession)
    tables = F.explode(F.array(*[F.struct(F.lit(i).alias("tab"), F.col("fp").bitwiseAND(F.lit(m)).alias("key")) for i, m in enumerate(masks())]))
    buckets = nodes.select("fp", tables.alias("t")).select("fp", "t.tab", "t.key")
    shared = ws.put("shared", buckets.groupBy("tab", "key").agg(F.count(F.lit(1)).alias("c")).filter("c > 1"))
    members = ws.put("members", buckets.join(shared, ["tab", "key"]))
    few = members.filter(F.col("c") <= pair_bucket)
    pairs = (
        few.alias("x").join(few.alias("y"), (F.col("x.tab") == F.col("y.tab")) & (F.col("x.key") == F.col("y.key")) & (F.col("x.fp") < F.col("y.fp")) & (F.bit_count(F.col("x.fp").bitwiseXOR(F.col("y.fp"))) <= RADIUS))
        .select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b"))
    )
    flips = F.array(F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit(_signed(1 << i))) for i in range(64)])
    around = (
        members.filter(F.col("c") > pair_bucket).select("fp").distinct()
        .select("fp", F.explode(flips).alias("centre"))
        .groupBy("centre").agg(F.collect_list("fp").alias("fps"), F.min("fp").alias("a"))  # 65 at most
        .filter(F.size("fps") > 1).select("a", F.explode("fps").alias("b")).filter("a <> b")
    )
    return pairs.unionByName(around).distinct()


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node of its component) of the graph of some edges, nodes in order."""
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    top = np.arange(len(nodes))
    while True:
        p, q = top[x], top[y]
        if (p == q).all():
            return nodes, nodes[top]
        np.minimum.at(top, np.maximum(p, q), np.minimum(p, q))  # roots only, each to a smaller one
        while (top[top] != top).any():
            top = top[top]


def _forests(batches):
    """Edges -> edges from each node to its root in the forest of every EDGES edges
    read: connected as before, and no more of them."""
    held, n = [], 0

    def rooted():
        node, root = forest(*(np.concatenate(v) for v in zip(*held, strict=True)))
        own = node != root
        return pa.RecordBatch.from_arrays([pa.array(node[own]), pa.array(root[own])], ["a", "b"])

    for batch in batches:
        held.append((batch.column("a").to_numpy(), batch.column("b").to_numpy()))
        n += batch.num_rows
        if n >= EDGES:
            yield rooted()
            held, n = [], 0
    if held:
        yield rooted()


def components(edges: DataFrame, ws: Workspace | None = None, max_rounds: int = 60) -> DataFrame:
    """(node, root): for each node of the edges (a, b) its component's least node. Tasks
    replace the edges they read by forests first; then stars are contracted."""
    ws = ws or Workspace(edges.sparkSession)

    def settled(name: str, e: DataFrame, most: int) -> tuple[DataFrame, tuple]:
        """The edges, at most so many, written with few files; their count and a sum of
        their hashes."""
        seen = Observation()
        e = e.observe(seen, F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("sign"))
        out = ws.put(name, e.coalesce(max(8, -(-most // EDGES))))
        return out, (seen.get["n"], seen.get["sign"])

    cur, mark = settled("e0", edges.select("a", "b").mapInArrow(lean(_forests), "a long, b long").distinct(), edges.count())
    for r in range(1, max_rounds + 1):
        if not mark[0]:
            break
        both = cur.unionByName(cur.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.filter("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        small = large.groupBy("a").agg(F.min("b").alias("m"))
        hooked = large.join(small, "a")
        edges = hooked.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(small.select("a", F.col("m").alias("b"))).filter("a <> b").distinct()
        nxt, now = settled(f"e{r}", edges, 2 * mark[0])
        ws.drop(f"e{r - 1}")
        cur, was, mark = nxt, mark, now
        if was == mark:
            break
    else:
        raise RuntimeError(f"{max_rounds} rounds did not settle the components")
    return cur.groupBy("a").agg(F.min("b").alias("root")).select(F.col("a").alias("node"), "root")


def _rooted(docs: DataFrame, text_col: str, id_col: str, ws: Workspace, words: int = 0) -> tuple[DataFrame, DataFrame]:
    """(doc_id, fp) of each row, with its class c and its set's parities p if shingles of
    so many words are asked for, and (fp, low, root) of each fingerprint."""
    rows, schema = (_classed(words), "doc_id long, fp long, c binary, p binary") if words else (_fingerprints, "doc_id long, fp long")
    fps = ws.put("fps", docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(lean(rows), schema))
    nodes = ws.put("nodes", fps.groupBy("fp").agg(F.min("doc_id").alias("low")))
    found = ws.put("roots", components(ws.put("links", links(nodes, ws=ws)), ws))
    return fps, nodes.join(found, nodes.fp == found.node, "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))


def _grouped(fps: DataFrame, rooted: DataFrame, ws: Workspace) -> DataFrame:
    lows = rooted.groupBy("root").agg(F.min("low").alias("component_id"))
    named = ws.put("named", rooted.join(lows, "root").select("fp", "component_id"))
    return fps.join(named, "fp").select("doc_id", "fp", "component_id")


def near_groups(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: doc_id, fp (long), component_id (least doc_id of the
    component)."""
    ws = Workspace(docs.sparkSession)
    return _grouped(*_rooted(docs, text_col, id_col, ws), ws)


class Sets:
    """The sets of shingles of some texts: x, their hashes in order, text after text; n,
    how many a text has; classes, 128-bit hashes of the sets. A shingle's hash is a
    polynomial of its bytes."""

    def __init__(self, texts: list, k: int, roll: Rolling | None = None):
        roll = roll or Rolling(31)
        hashes, sizes = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for part in portions(texts):
            words = Words(part)
            a, b, many = words.shingles(k)
            h = np.empty(len(a), np.uint64)
            for i in range(0, len(a), VOTES):
                p, q = a[i : i + VOTES], b[i : i + VOTES]
                h[i : i + VOTES] = roll.spans(roll.prefixes(words.buf[p[0] : q[-1]]), p - p[0], q - p[0])
            end = np.cumsum(many)
            for i, j in zip((end - many).tolist(), end.tolist(), strict=True):
                h[i:j].sort()
            fresh = np.ones(len(h), bool)
            fresh[1:] = h[1:] != h[:-1]
            fresh[(end - many)[many > 0]] = True
            kept = np.concatenate(([0], np.cumsum(fresh)))
            hashes.append(h[fresh])
            sizes.append(kept[end] - kept[end - many])
        self.x, self.n = np.concatenate(hashes), np.concatenate(sizes)
        self.end = np.cumsum(self.n)

    def each(self) -> list[np.ndarray]:
        return [self.x[e - n : e] for e, n in zip(self.end.tolist(), self.n.tolist(), strict=True)]

    @property
    def parities(self) -> list[bytes]:
        """For each set PARITY bits: whether an odd number of its shingles fall into each
        cell. Sets differ in at least as many shingles as their bits differ."""
        cell = (_mix(self.x, np.full(1, 1, np.uint64)) % np.uint64(PARITY)).astype(np.int64)
        out = []
        for i in range(0, len(self.n), 1024):
            n = self.n[i : i + 1024]
            begin, end = self.end[i] - self.n[i], self.end[i + len(n) - 1]
            odd = np.bincount(np.repeat(np.arange(len(n)), n) * PARITY + cell[begin:end], minlength=len(n) * PARITY) & 1
            out += [row.tobytes() for row in np.packbits(odd.astype(np.uint8).reshape(len(n), PARITY), axis=1)]
        return out

    @property
    def classes(self) -> list[bytes]:
        return [xxhash.xxh3_128_digest(s.tobytes()) for s in self.each()]


def _texts(batch) -> list:
    return batch.column("text").cast(pa.binary()).to_pylist()


def _classed(words: int):
    def rows(batches):
        roll = Rolling(31)
        for batch in bites(batches):
            fp = fingerprints(_texts(batch)).view(np.int64)
            sets = Sets(_texts(batch), words, roll)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fp), pa.array(sets.classes, pa.binary()), pa.array(sets.parities, pa.binary())], ["doc_id", "fp", "c", "p"])

    return rows


def _counted(words: int):
    """Texts -> the sketch of a task: cells and how many texts' shingles fall there."""

    def rows(batches):
        roll, cells = Rolling(31), np.zeros(SKETCH, np.int64)
        for batch in bites(batches):
            cells += np.bincount((Sets(_texts(batch), words, roll).x % np.uint64(SKETCH)).astype(np.int64), minlength=SKETCH)
        at = np.flatnonzero(cells)
        for i in range(0, len(at), 100_000):
            part = at[i : i + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), pa.array(cells[part])], ["cell", "n"])

    return rows


def shingle_order(texts: DataFrame, words: int) -> np.ndarray:
    """How many texts' shingles fall into each cell of a sketch of all texts: common
    shingles are in full cells, and rank last. SKETCH numbers, whatever the input."""
    seen = texts.mapInArrow(lean(_counted(words)), "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(SKETCH, np.int64)
    out[seen.column("cell").to_numpy()] = seen.column("n").to_numpy()
    return out


def _mix(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    x = (x ^ (y * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def _listed(sent, words: int, similarity: float):
    """Texts -> a row for each list the text's set enters: the list, the class, the set's
    size, how many of its shingles come from here on, and the side in a list of two
    blocks (2: one block)."""

    def rows(batches):
        cells, roll = sent.value, Rolling(31)
        load = cells.mean()
        usual = load + 4 * load**0.5
        for batch in bites(batches):
            sets = Sets(_texts(batch), words, roll)
            n, x, classes = sets.n, sets.x, pa.array(sets.classes, pa.binary())
            if not len(x):
                continue
            doc = np.repeat(np.arange(len(n)), n)
            freq = cells[(x % np.uint64(SKETCH)).astype(np.int64)]
            by = np.lexsort((x, freq, doc))
            place = np.arange(len(x)) - np.repeat(np.cumsum(n) - n, n)
            head = place < (n - np.ceil(similarity * n - SLACK).astype(np.int64) + 1)[doc]
            by, doc, place = by[head], doc[head], place[head]
            x, blocks = x[by], np.maximum(1, np.ceil((freq[by] - usual) / LIST_ROWS).astype(np.int64))
            own = np.array([xxhash.xxh3_64_intdigest(c) for c in classes.to_pylist()], np.uint64)
            mine = (own[doc] % blocks.astype(np.uint64)).astype(np.int64)
            other = np.arange(blocks.sum()) - np.repeat(np.cumsum(blocks) - blocks, blocks)
            x, doc, place, mine = (np.repeat(v, blocks) for v in (x, doc, place, mine))
            name = _mix(_mix(x, np.minimum(mine, other).astype(np.uint64)), np.maximum(mine, other).astype(np.uint64))
            side = np.where(mine == other, 2, mine > other)
            for i in range(0, len(x), 100_000):
                cut = slice(i, i + 100_000)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(name[cut].view(np.int64)), classes.take(pa.array(doc[cut])), pa.array(n[doc[cut]]), pa.array((n[doc] - place)[cut]), pa.array(side[cut].astype(np.int32))],
                    ["list", "c", "n", "rest", "side"],
                )

    return rows


def _whole_lists(batches):
    """Rows sorted by list -> tables that hold each list whole."""
    held = []
    for batch in batches:
        if not batch.num_rows:
            continue
        x = batch.column("list").to_numpy()
        others = np.flatnonzero(x != x[-1])
        last = int(others[-1]) + 1 if len(others) else 0  # where the last list begins
        if last:
            held.append(batch.slice(0, last))
        elif held and held[-1].column("list")[-1].as_py() == x[0]:  # it goes on
            held.append(batch)
            continue
        if held:
            yield pa.Table.from_batches(held)
        held = [batch.slice(last)]
    if held:
        yield pa.Table.from_batches(held)


def _coded(c: pa.ChunkedArray) -> tuple[np.ndarray, pa.Array]:
    """Numbers for the classes, and the classes."""
    coded = pa.concat_arrays(c.chunks).dictionary_encode()
    return coded.indices.to_numpy().astype(np.int64), coded.dictionary


def _runs(*keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each row of sorted keys the number of its run, and each run's end."""
    new = np.zeros(len(keys[0]), bool)
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return np.cumsum(new), np.append(np.flatnonzero(new), len(new))


def _shared_lists(batches):
    """One row a class of each list; lists of one class are dropped."""
    for t in _whole_lists(batches):
        x, code = t.column("list").to_numpy(), _coded(t.column("c"))[0]
        at = np.lexsort((code, x))
        run, end = _runs(x[at], code[at])
        at = at[np.concatenate(([0], end[:-1]))]
        run, end = _runs(x[at])
        alone = np.diff(end, prepend=0) < 2
        yield from t.take(pa.array(at[~alone[run]])).to_batches(max_chunksize=100_000)


def _candidates(similarity: float, every: bool):
    """Lists -> pairs of classes that may be similar, of different components: all of
    them, or only neighbours in order of size and each with the list's hub, the row with
    most shingles from here on (of each side): what has few rare shingles is nearest to
    all. Pairs whose parities differ in too many bits cannot be similar."""

    def rows(batches):
        for t in _whole_lists(batches):
            x, r, n, rest, side = (t.column(c).to_numpy() for c in ("list", "r", "n", "rest", "side"))
            at = np.lexsort((r, x) if every else (n, x))
            x, r, n, rest, side = (v[at] for v in (x, r, n, rest, side))
            code, names = _coded(t.column("c"))
            code = code[at]
            odd = np.frombuffer(b"".join(t.column("p").to_pylist()), np.uint64).reshape(-1, PARITY // 64)[at]
            run, end = _runs(x)

            def kept(a, b):
                na, nb = n[a], n[b]
                both = similarity / (1 + similarity) * (na + nb) - SLACK  # shared at least
                ok = (r[a] != r[b]) & ((side[a] == 2) | (side[a] != side[b])) & (np.minimum(na, nb) >= similarity * np.maximum(na, nb) - SLACK)
                ok &= np.minimum(rest[a], rest[b]) >= both
                a, b, apart = a[ok], b[ok], (na + nb - 2 * both)[ok]
                ok = np.bitwise_count(odd[a] ^ odd[b]).sum(axis=1) <= apart
                a, b = a[ok], b[ok]
                a, b = np.where(r[a] < r[b], a, b), np.where(r[a] < r[b], b, a)
                _, one = np.unique(code[a] * len(names) + code[b], return_index=True)
                a, b = a[one], b[one]
                for i in range(0, len(a), 100_000):
                    p, q = a[i : i + 100_000], b[i : i + 100_000]
                    yield pa.RecordBatch.from_arrays([names.take(pa.array(code[p])), names.take(pa.array(code[q])), pa.array(r[p]), pa.array(r[q])], ["ca", "cb", "ra", "rb"])

            if every:
                own, owns = _runs(x, r)
                first = owns[own]  # rows of the own component are skipped, not compared
                many = end[run] - first
            else:
                by = np.lexsort((-rest, side, run))
                hubs = by[np.concatenate(([0], _runs(run[by], side[by])[1][:-1]))]
                first = np.concatenate((np.arange(1, len(x) + 1), np.concatenate(([0], end[:-1]))[run[hubs]]))
                many = np.concatenate((np.minimum(end[run], first[: len(x)] + 1) - first[: len(x)], np.diff(end, prepend=0)[run[hubs]]))
            left = np.arange(len(x)) if every else np.concatenate((np.arange(len(x)), hubs))
            upto = np.cumsum(many)
            i = 0
            while i < len(left):
                j = max(i + 1, int(np.searchsorted(upto, (upto[i - 1] if i else 0) + PAIRS_AT_ONCE, "right")))
                a = np.repeat(np.arange(i, j), many[i:j])
                b = np.arange(len(a)) - np.repeat(np.cumsum(many[i:j]) - many[i:j], many[i:j]) + first[a]
                i = j
                yield from kept(left[a], b)

    return rows


def _wanted_sets(sent, words: int):
    """Texts -> classes and sets, of the wanted classes and few others."""

    def rows(batches):
        roll = Rolling(31)
        for batch in bites(batches):
            sets = Sets(_texts(batch), words, roll)
            found = [(c, s) for c, s in zip(sets.classes, sets.each(), strict=True) if sent.value[xxhash.xxh3_64_intdigest(c) % WANTED_BITS]]
            yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in found], pa.binary()), pa.array([s.view(np.int64) for _, s in found], pa.list_(pa.int64()))], ["c", "s"])

    return rows


def _places(batches):
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array(np.unique([xxhash.xxh3_64_intdigest(c) % WANTED_BITS for c in batch.column("c").to_pylist()]).astype(np.int64))], ["at"])


def similar_pairs(texts: DataFrame, pairs: DataFrame, ws: Workspace, name: str, words: int, similarity: float) -> DataFrame:
    """(a, b): components of those pairs of classes whose sets are similar."""
    wanted = ws.put(f"wanted{name}", pairs.select(F.explode(F.array("ca", "cb")).alias("c")).distinct())
    bits = np.zeros(WANTED_BITS, bool)
    bits[wanted.mapInArrow(lean(_places), "at long").distinct().toArrow().column("at").to_numpy()] = True
    sent = texts.sparkSession.sparkContext.broadcast(bits)
    sets = texts.mapInArrow(lean(_wanted_sets(sent, words)), "c binary, s array<long>").join(wanted, "c", "left_semi").dropDuplicates(["c"])
    sets = ws.put(f"sets{name}", sets)
    of = lambda x: sets.select(F.col("c").alias(f"c{x}"), F.col("s").alias(f"s{x}"))
    shared = pairs.join(of("a"), "ca").join(of("b"), "cb").withColumn("i", F.size(F.array_intersect("sa", "sb")))
    return shared.filter((F.col("i") > 0) & (F.col("i") >= similarity * (F.size("sa") + F.size("sb") - F.col("i")))).select(F.col("ra").alias("a"), F.col("rb").alias("b")).distinct()


def similar_roots(texts: DataFrame, known: DataFrame, roots: DataFrame, ws: Workspace, words: int, similarity: float) -> DataFrame:
    """(root, top): each root's component when similar sets are linked too. known:
    (c, p, root) of each text."""
    spark = texts.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def topped(name: str, below: DataFrame, edges: DataFrame) -> DataFrame:
        """(root, top), where the edges link some of the tops below."""
        found = components(edges, Workspace(spark)).select("node", F.col("root").alias("above"))
        return ws.put(name, below.join(found, below.top == found.node, "left").select("root", F.coalesce("above", "top").alias("top")))

    def by_list(rows: DataFrame) -> DataFrame:
        return rows.repartition(parts, "list").sortWithinPartitions("list")

    order = spark.sparkContext.broadcast(shingle_order(texts, words))
    schema = "list long, c binary, n long, rest long, side int"
    lists = ws.put("lists", by_list(texts.mapInArrow(lean(_listed(order, words, similarity)), schema)).mapInArrow(lean(_shared_lists), schema))
    least = ws.put("classes", known.groupBy("c").agg(F.min("root").alias("r"), F.first("p").alias("p")))
    edges = ws.put("edges0", known.join(least.select("c", "r"), "c").filter("root <> r").select(F.col("root").alias("a"), F.col("r").alias("b")).distinct())
    top = topped("top0", roots.select("root", F.col("root").alias("top")), edges)
    for name, every in (("1", False), ("2", True)):
        named = least.join(top, least.r == top.root).select("c", "p", F.col("top").alias("r"))
        pairs = ws.put(f"pairs{name}", by_list(lists.join(named, "c")).mapInArrow(lean(_candidates(similarity, every)), "ca binary, cb binary, ra long, rb long").distinct())
        edges = ws.put(f"edges{name}", similar_pairs(texts, pairs, ws, name, words, similarity))
        top = topped(f"top{name}", top, edges)
    return top


def similar_groups(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", words: int = SIMILAR_WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """As ``near_groups``, with texts of the given similarity linked as well."""
    ws = Workspace(docs.sparkSession)
    fps, rooted = _rooted(docs, text_col, id_col, ws, words)
    rooted = ws.put("rooted", rooted)
    known = ws.put("known", fps.join(rooted, "fp").select("c", "p", "root"))
    top = similar_roots(docs.select(F.col(text_col).alias("text")), known, rooted.select("root").distinct(), ws, words, similarity)
    return _grouped(fps, rooted.join(top, "root").select("fp", "low", F.col("top").alias("root")), ws)


def hex_fingerprint(fp) -> object:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
