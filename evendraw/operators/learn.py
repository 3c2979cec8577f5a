"""Training on a sample of a join instead of the join."""

from __future__ import annotations

import sys
import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.ml import Pipeline
from pyspark.ml.classification import LinearSVC
from pyspark.ml.clustering import KMeans
from pyspark.ml.evaluation import MulticlassClassificationEvaluator
from pyspark.ml.feature import OneHotEncoder, StandardScaler, StringIndexer, VectorAssembler
from pyspark.ml.regression import LinearRegression
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keep import keep
from ..plans.model import JoinQuery
from .baselines import full_join

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors may not have this package

COLUMNS = [
    ("n", "n_regionkey"), ("s", "s_acctbal"), ("l1", "l_quantity"), ("l1", "l_extendedprice"), ("l1", "l_discount"), ("l1", "l_shipdate"), ("l1", "y"),
    ("o1", "o_totalprice"), ("o1", "o_orderpriority"), ("l2", "l_quantity"), ("l2", "l_extendedprice"), ("l2", "l_discount"), ("l2", "l_returnflag"), ("l2", "l_shipdate"),
]
WORDS = ["n_n_regionkey", "o1_o_orderpriority", "l2_l_returnflag"]
NUMBERS = ["s_s_acctbal", "l1_l_quantity", "l1_l_extendedprice", "l1_l_discount", "l1_day", "o1_o_totalprice", "l2_l_quantity", "l2_l_extendedprice", "l2_l_discount", "l2_day", "days", "gap", "net1", "net2"]


def features(query: JoinQuery, sample: DataFrame, *kept: str, few: bool = False) -> DataFrame:
    """The sample's payload, day numbers, the days between the shipments, discounted
    prices, and the label; and columns of the sample that are kept."""
    wide = query.payload(sample, COLUMNS, few)
    epoch = F.lit("1995-01-02").cast("date")
    day1, day2 = F.datediff("l1_l_shipdate", epoch), F.datediff("l2_l_shipdate", epoch)
    return wide.select(
        *kept, *[F.col(c).cast("string").alias(c) for c in WORDS], *[c for c in NUMBERS if c in wide.columns], day1.alias("l1_day"), day2.alias("l2_day"), (day1 - day2).alias("days"), F.abs(day1 - day2).alias("gap"),
        (F.col("l1_l_extendedprice") * (1 - F.col("l1_l_discount"))).alias("net1"), (F.col("l2_l_extendedprice") * (1 - F.col("l2_l_discount"))).alias("net2"), F.col("l1_y").cast("double").alias("label"),
    )


#: Rows of a task's part of a kept training set.
PART_ROWS = 10_000


def packed(df: DataFrame, rows: int) -> DataFrame:
    """About so many rows of features in few parts, kept: a fit reads them in each of its
    steps, and small parts would make most of its time."""
    return keep(df.repartition(max(1, min(df.sparkSession.sparkContext.defaultParallelism, -(-rows // PART_ROWS)))))


def pipeline(max_iter: int = 30) -> Pipeline:
    index = [StringIndexer(inputCol=c, outputCol=f"{c}_i", handleInvalid="keep") for c in WORDS]
    hot = OneHotEncoder(inputCols=[f"{c}_i" for c in WORDS], outputCols=[f"{c}_v" for c in WORDS])
    build = VectorAssembler(inputCols=[*NUMBERS, *[f"{c}_v" for c in WORDS]], outputCol="raw")
    return Pipeline(stages=[*index, hot, build, StandardScaler(inputCol="raw", outputCol="features", withMean=False), LinearSVC(maxIter=max_iter, regParam=REG)])


def accuracy(model, test: DataFrame) -> float:
    return MulticlassClassificationEvaluator(metricName="accuracy").evaluate(model.transform(test))


def curve(train: DataFrame, test: DataFrame, sizes: list[int], order: str = "walk") -> list[dict]:
    """Accuracy and times by sample size; smaller samples are the first walks of larger."""
    out = []
    for n in sizes:
        part = train.filter(F.col(order) < n).drop(order)
        began = time.time()
        model = pipeline().fit(part)
        trained = time.time()
        acc = accuracy(model, test)
        out.append({"size": n, "accuracy": acc, "train_s": trained - began, "test_s": time.time() - trained})
    return out


def compare(train: DataFrame, query: JoinQuery, test: DataFrame, size: int, order: str = "walk") -> dict[str, dict]:
    """Training on a sample of so many rows, and on the whole join; the error of the
    latter's model is the inherent one."""
    sampled = curve(train, test, [size], order)[0]
    began = time.time()
    model = fit_join(query)
    trained = time.time()
    acc = model.accuracy(test)
    full = {"accuracy": acc, "inherent_error": 1 - acc, "train_s": trained - began, "test_s": time.time() - trained}
    return {"sample": sampled, "full join": full}


# ---- the whole join ---------------------------------------------------------------------

#: The two sides of the training query meet in the customer alone: a result is a pair of a
#: row of each. All its features are of one side, but for the days between the shipments.
LEFT, RIGHT = ["n", "s", "l1", "o1", "c"], ["c", "o2", "l2"]
LEFT_WORDS, RIGHT_WORDS = WORDS[:2], WORDS[2:]
LEFT_NUMBERS = ["s_s_acctbal", "l1_l_quantity", "l1_l_extendedprice", "l1_l_discount", "o1_o_totalprice", "net1", "l1_day"]
RIGHT_NUMBERS = ["l2_l_quantity", "l2_l_extendedprice", "l2_l_discount", "net2", "l2_day"]
PAIR_NUMBERS = ["days", "gap"]
#: Rows of both sides in a block, pairs of a customer that a block may hold, and pairs
#: worked on at once.
BLOCK_ROWS, BLOCK_PAIRS, AT_ONCE = 20_000, 4_000_000, 1 << 16
REG, TOLERANCE = 1e-4, 1e-6


def sides(query: JoinQuery) -> tuple[DataFrame, DataFrame]:
    """(key, rid, features of one side), and the label on the left; the whole join is their
    join by key."""
    epoch = F.lit("1995-01-02").cast("date")

    def side(aliases: list[str], line: str, net: str, words: list[str], numbers: list[str], *label: str) -> DataFrame:
        part = query.subset(aliases)
        wide = query.payload(full_join(part), [x for x in COLUMNS if x[0] in aliases])
        wide = wide.withColumn(f"{line}_day", F.datediff(f"{line}_l_shipdate", epoch)).withColumn(net, F.col(f"{line}_l_extendedprice") * (1 - F.col(f"{line}_l_discount")))
        return wide.select(F.col("rid_c").alias("key"), F.col(f"rid_{line}").alias("rid"), *[F.col(w).cast("string").alias(w) for w in words], *[F.col(x).cast("double").alias(x) for x in (*numbers, *label)])

    left = side(LEFT, "l1", "net1", LEFT_WORDS, LEFT_NUMBERS, "l1_y").withColumnRenamed("l1_y", "label")
    return left, side(RIGHT, "l2", "net2", RIGHT_WORDS, RIGHT_NUMBERS)


def blocks(left: DataFrame, right: DataFrame, labels: dict[str, list[str]]) -> DataFrame:
    """Both sides dealt by customer into blocks of numbers, kept, of about BLOCK_ROWS rows:
    (x1, sign, x2, low, high), where the partners of a left row are the right rows from low
    to high. Customers of very many pairs are dealt over blocks by their left rows."""
    n1, n2 = (x.groupBy("key").agg(F.count(F.lit(1)).alias(n)) for x, n in ((left, "n1"), (right, "n2")))
    both = keep(n1.join(n2, "key").select("key", F.col("n1") + F.col("n2"), F.ceil(F.col("n1") * F.col("n2") / BLOCK_PAIRS).alias("dealt")).toDF("key", "rows", "dealt"))
    total = both.agg(F.sum(F.col("rows") * F.col("dealt"))).first()[0] or 0
    block = F.pmod(F.xxhash64("key", "deal"), F.lit(total // BLOCK_ROWS + 1)).alias("block")
    hot = [F.when(F.col(w) == x, 1.0).otherwise(0.0).alias(f"{w}={x}") for w, found in labels.items() for x in found]  # an unknown word is no column
    of1 = [c for c in left.columns if c in LEFT_NUMBERS]
    of2 = [c for c in right.columns if c in RIGHT_NUMBERS]
    cut = sum(len(labels[w]) for w in LEFT_WORDS)
    one = left.join(both, "key").withColumn("deal", F.pmod(F.xxhash64("rid"), F.col("dealt"))).select(block, "key", "deal", "label", *hot[:cut], *of1)
    two = right.join(both, "key").withColumn("deal", F.explode(F.sequence(F.lit(0).cast("long"), F.col("dealt") - 1))).select(block, "key", "deal", *hot[cut:], *of2)

    def matrix(t: pa.Table, skip: int, at: np.ndarray) -> np.ndarray:
        out = np.column_stack([t.column(i).to_numpy().astype("f8") for i in range(skip, t.num_columns)])[at] if len(at) else np.zeros((0, t.num_columns - skip))
        if not np.isfinite(out).all():
            raise ValueError("a feature is null or no number")
        return out

    def pack(a: pa.Table, b: pa.Table) -> pa.Table:
        group = [np.rec.fromarrays([t.column("key").to_numpy(), t.column("deal").to_numpy()]) for t in (a, b)]
        codes = np.unique(np.concatenate(group), return_inverse=True)[1]
        of1, of2 = codes[: len(a)], codes[len(a) :]
        at1, at2 = np.argsort(of1, kind="stable"), np.argsort(of2, kind="stable")
        low, high = (np.searchsorted(of2[at2], of1[at1], s) for s in ("left", "right"))
        met = high > low
        x1, x2 = matrix(a, 3, at1)[met], matrix(b, 3, at2)
        parts = [x1[:, 1:], np.where(x1[:, 0] > 0.5, 1.0, -1.0), x2, low[met], high[met]]
        return pa.table({n: pa.array([np.ascontiguousarray(x).tobytes()], pa.binary()) for n, x in zip(("x1", "sign", "x2", "low", "high"), parts, strict=True)})

    made = one.groupBy("block").cogroup(two.groupBy("block")).applyInArrow(pack, "x1 binary, sign binary, x2 binary, low binary, high binary")
    return keep(made)


def _opened(row: dict, wide2: int) -> tuple[np.ndarray, ...]:
    sign, low, high = np.frombuffer(row["sign"]), np.frombuffer(row["low"], "i8"), np.frombuffer(row["high"], "i8")
    return np.frombuffer(row["x1"]).reshape(len(sign), -1), sign, np.frombuffer(row["x2"]).reshape(-1, wide2), low, high


def _pairs(low: np.ndarray, high: np.ndarray) -> Iterator[tuple[slice, slice]]:
    """Left rows and all their partners: a customer's, or as many of its left rows as make
    AT_ONCE pairs."""
    ends = [*(np.flatnonzero(np.diff(low)) + 1).tolist(), len(low)] if len(low) else []
    a = 0
    for end in ends:
        lo, hi = int(low[a]), int(high[a])
        step = max(1, AT_ONCE // (hi - lo))
        while a < end:
            b = min(end, a + step)
            yield slice(a, b), slice(lo, hi)
            a = b


def _merged(a: tuple, b: tuple) -> tuple:
    """(count, means, sums of squares about them) of two sets together."""
    n = a[0] + b[0]
    if not n:
        return a
    d = b[1] - a[1]
    return n, a[1] + d * (b[0] / n), a[2] + b[2] + d * d * (a[0] * b[0] / n)


def _moments(x1, sign, x2, low, high) -> tuple:
    """Of every feature over the pairs of a block."""

    def of(x: np.ndarray, w: np.ndarray) -> tuple:
        mean = w @ x / max(w.sum(), 1)
        return float(w.sum()), mean, w @ (x - mean) ** 2

    n1 = (high - low).astype("f8")
    n2 = np.cumsum(np.bincount(low, minlength=len(x2) + 1) - np.bincount(high, minlength=len(x2) + 1))[: len(x2)].astype("f8")
    pair = (0.0, np.zeros(2), np.zeros(2))
    for i, j in _pairs(low, high):
        days = (x1[i, -1][:, None] - x2[j, -1]).ravel()
        pair = _merged(pair, of(np.column_stack([days, np.abs(days)]), np.ones(len(days))))
    return pair[0], *(np.concatenate(x) for x in zip(of(x1, n1)[1:], of(x2, n2)[1:], pair[1:], strict=True))


def _hinge(x1, sign, x2, low, high, u: np.ndarray, base: float) -> np.ndarray:
    """The loss over the pairs of a block, and its slopes by the margin's base and by u."""
    p1, p2 = x1.shape[1], x2.shape[1]
    day1, day2 = x1[:, -1], np.ascontiguousarray(x2[:, -1])
    f1 = x1 @ u[:p1] + u[p1 + p2] * day1 + base
    f2 = x2 @ u[p1 : p1 + p2] - u[p1 + p2] * day2
    loss, gap_slope, by1, by2 = 0.0, 0.0, np.zeros(len(x1)), np.zeros(len(x2))
    for i, j in _pairs(low, high):
        gap = np.abs(day1[i, None] - day2[j])
        slack = gap * u[-1]
        slack += f1[i, None]
        slack += f2[j]
        slack *= -sign[i, None]
        slack += 1
        on = (slack > 0).astype("f8")
        loss += float(np.vdot(slack, on))
        by1[i] = -sign[i] * on.sum(axis=1)
        by2[j] -= sign[i] @ on
        gap *= on
        gap_slope -= float(sign[i] @ gap.sum(axis=1))
    return np.concatenate([[loss, by1.sum()], by1 @ x1, by2 @ x2, [by1 @ day1 - by2 @ day2, gap_slope]])


def descend_slopes(value, w: np.ndarray, steps: int, memory: int = 10) -> np.ndarray:
    """A least point of value(w) -> (value, slopes) by a limited memory of past slopes."""
    f, g = value(w)
    past: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(steps):
        d, used = g.copy(), []
        for s, y in reversed(past):
            used.append(s @ d / (s @ y))
            d -= used[-1] * y
        d *= past[-1][0] @ past[-1][1] / (past[-1][1] @ past[-1][1]) if past else 1 / max(np.linalg.norm(g), 1e-12)
        for (s, y), x in zip(past, reversed(used), strict=True):
            d += (x - y @ d / (s @ y)) * s
        step, slope = 1.0, -(d @ g)
        if slope >= 0:
            break
        while True:
            f1, g1 = value(w - step * d)
            if f1 <= f + 1e-4 * step * slope or step < 1e-6:
                break
            step /= 2
        if f1 >= f:
            break
        if (s := -step * d) @ (y := g1 - g) > 1e-12:
            past = [*past, (s, y)][-memory:]
        w, g, gain, f = w - step * d, g1, f - f1, f1
        if gain <= TOLERANCE * max(abs(f), TOLERANCE):
            break
    return w


@dataclass
class JoinModel:
    """A linear model of the features: the margin is base and the weights of numbers and
    of words. loss: what was made least."""

    base: float
    weights: dict[str, float]
    loss: float
    rows: int

    def margin(self):
        out = F.lit(self.base)
        for c, u in self.weights.items():
            word, _, x = c.partition("=")
            out = out + (F.lit(u) * F.col(c) if not _ else F.when(F.col(word) == x, u).otherwise(0.0))
        return out

    def accuracy(self, test: DataFrame) -> float:
        return test.agg(F.avg(F.when((self.margin() > 0) == (F.col("label") > 0.5), 1.0).otherwise(0.0))).first()[0]


def fit_join(query: JoinQuery, max_iter: int = 30) -> JoinModel:
    """The linear support vector machine of ``pipeline`` (same loss, scales and penalty) on
    every result of the training query, which is never put together: a step adds up the
    slopes of all pairs of a customer's rows, block by block, from numbers of its sides."""
    left, right = (keep(x) for x in sides(query))
    labels = {w: sorted(r[0] for r in x.select(w).where(F.col(w).isNotNull()).distinct().collect()) for x, found in ((left, LEFT_WORDS), (right, RIGHT_WORDS)) for w in found}  # a row a word
    made = blocks(left, right, labels)
    names = [[f"{w}={x}" for w in words for x in labels[w]] + numbers for words, numbers in ((LEFT_WORDS, LEFT_NUMBERS), (RIGHT_WORDS, RIGHT_NUMBERS))]
    wide2, columns = len(names[1]), [*names[0], *names[1], *PAIR_NUMBERS]

    def over(of, join) -> np.ndarray | tuple | None:
        """of(block) of every block put together: in tasks, then a row a task here."""

        def run(batches):
            out = None
            for batch in batches:
                for row in batch.to_pylist():
                    got = of(*_opened(row, wide2))
                    out = got if out is None else join(out, got)
            if out is not None:
                flat = out if isinstance(out, np.ndarray) else np.concatenate([[out[0]], *out[1:]])
                yield pa.RecordBatch.from_pydict({"v": pa.array([flat.tolist()], pa.list_(pa.float64()))})

        return [np.array(r.v) for r in made.mapInArrow(run, "v array<double>").collect()]

    p = len(columns)
    n, mean, squares = 0.0, np.zeros(p), np.zeros(p)
    for v in over(_moments, _merged):
        n, mean, squares = _merged((n, mean, squares), (v[0], v[1 : p + 1], v[p + 1 :]))
    if not n:
        raise ValueError("the join is empty")
    std = np.sqrt(squares / max(n - 1, 1))
    scale = np.where(std > 1e-12 * np.abs(mean), 1 / np.where(std > 0, std, 1), 0.0)

    def value(w: np.ndarray) -> tuple[float, np.ndarray]:
        u = w[:-1] * scale
        base = w[-1] - u @ mean
        v = sum(over(lambda *block: _hinge(*block, u, base), np.add)) / n
        return v[0] + REG / 2 * (w[:-1] @ w[:-1]), np.append(scale * (v[2:] - mean * v[1]) + REG * w[:-1], v[1])

    w = descend_slopes(value, np.zeros(p + 1), max_iter)
    u = w[:-1] * scale
    return JoinModel(float(w[-1] - u @ mean), dict(zip(columns, map(float, u), strict=True)), value(w)[0], round(n))


def regression(df: DataFrame, inputs: list[str], label: str):
    """A least-squares fit on a sample."""
    return LinearRegression(labelCol=label).fit(VectorAssembler(inputCols=inputs, outputCol="features").transform(df))


def clusters(df: DataFrame, inputs: list[str], k: int, seed: int = 1):
    """k-means on a sample."""
    return KMeans(k=k, seed=seed).fit(VectorAssembler(inputCols=inputs, outputCol="features").transform(df))
