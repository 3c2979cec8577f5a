"""Random walks, and the sampler that explores online.

Pilot walks choose children uniformly. The product of the degrees below a choice
estimates the results below its key without bias, dead walks counting zero. Keys with
enough walks get an upper confidence limit as their bound; what else a walk meets is
counted exactly, but only for the keys that the walks of the round occupy, level by
level in batches. A bound found below its children's total is dropped for an exact
count, and every round drawn with it is thrown away, since those rounds are the ones
in which results under that key came too rarely."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.numeric import big
from ..functions.keep import Scratch, keep
from ..functions.prefix import running_total
from ..functions.rng import below, draw
from ..plans.model import JoinQuery, JoinTree
from . import stats as st
from .collect import SampleResult, collect
from .descend import FEW_WALKS, Positions, Rng, few, numbered, position_index
from .levels import bucket_of

THETA, Z = 64, 4.75
#: Walks past a key before the share of completed ones may lower its limit.
FEEDBACK_WALKS = 256


def pilot(pos: Positions, walks: DataFrame, rng: Rng, scratch: Scratch | None = None) -> DataFrame:
    """Uniform walks, kept when they die: rid_alias (null below the death), attributes,
    and d_alias, the degree at each edge (0 where it died, null after). scratch: for few
    walks, of which the indexes need only hold what they reach."""
    tree = pos.tree
    size = pos.stats[tree.root]["size"]
    r = lambda a: draw(rng.mode, F.lit(rng.seed), F.col("round"), F.col("walk"), F.lit(a))
    if size == 0:
        return walks.limit(0).join(pos.index[tree.root].withColumnRenamed("pos", "walk"), "walk")
    out = walks.withColumn("pos", F.pmod(r(tree.root), F.lit(size))).join(pos.index[tree.root], "pos").drop("pos")
    for a in tree.preorder()[1:]:
        out = out.withColumn("pos", F.when(F.col(f"d_{a}") > 0, F.pmod(r(a), F.col(f"d_{a}"))))
        if scratch:
            out = scratch.put(out)
        index = pos.placed(a, out.filter("pos is not null")) if scratch else pos.index[a]
        out = out.join(index, [*tree.keys[a], "pos"], "left").drop("pos")
    return out


def _below(tree: JoinTree, alias: str):
    """The estimate of the results below the row chosen at alias."""
    est = F.lit(1.0)
    for g in tree.children(alias):
        est = est * F.coalesce(F.col(f"d_{g}").cast("double"), F.lit(0.0)) * _below(tree, g)
    return est


def size_estimate(pos: Positions, walked: DataFrame) -> DataFrame:
    """One row: walks, estimate of the join's size, half width at z = 1.96."""
    root = pos.tree.root
    w = F.lit(float(pos.stats[root]["size"])) * _below(pos.tree, root)
    return walked.agg(F.count(F.lit(1)).alias("walks"), F.avg(w).alias("estimate"), (F.lit(1.96) * F.coalesce(F.stddev(w), F.lit(0.0)) / F.sqrt(F.count(F.lit(1)))).alias("half_width"))


def confidence_bounds(pos: Positions, walked: DataFrame, theta: int = THETA, z: float = Z) -> dict[str, DataFrame]:
    """alias -> (keys, m, mean, B): upper limits of the results below each key on the
    edge to alias that at least theta walks passed. Without variance a key is trusted
    only after four times as many walks."""
    out = {}
    for a in pos.tree.preorder()[1:]:
        est = F.col(f"d_{a}").cast("double") * _below(pos.tree, a)
        g = walked.filter(F.col(f"d_{a}").isNotNull()).groupBy(*pos.tree.keys[a]).agg(F.count(F.lit(1)).alias("m"), F.avg(est).alias("mean"), F.coalesce(F.stddev(est), F.lit(0.0)).alias("s"), F.max(est).alias("top"))
        limit = F.when(F.col("s") > 0, F.col("mean") + z * F.col("s") / F.sqrt("m")).otherwise(F.greatest("mean", "top"))
        out[a] = g.filter((F.col("m") >= theta) & ((F.col("s") > 0) | (F.col("m") >= 4 * theta)) & (F.col("top") > 0)).select(*pos.tree.keys[a], "m", "mean", F.ceil(limit).cast("long").alias("B"))
    return out


def exact_below(query: JoinQuery, tree: JoinTree, alias: str, keys: DataFrame) -> DataFrame:
    """(keys, S): exact results below the given key values on the edge to alias, by a
    pass over the rows that they reach and no others."""
    rows = query.narrow(alias).join(keys, tree.keys[alias], "left_semi")
    return _summed(rows, tree, alias, lambda g: exact_below(query, tree, g, rows.select(*tree.keys[g]).distinct()))


def _summed(rows: DataFrame, tree: JoinTree, alias: str, below_child: Callable[[str], DataFrame]) -> DataFrame:
    w = None
    for g in tree.children(alias):
        rows = rows.join(below_child(g).withColumnRenamed("S", f"_S_{g}"), tree.keys[g])
        w = F.col(f"_S_{g}") if w is None else (w * F.col(f"_S_{g}")).cast("decimal(38,0)")
    total = F.count(F.lit(1)) if w is None else F.sum(w)  # a leaf's rows count one each
    return rows.groupBy(*tree.keys[alias]).agg(total.cast("decimal(38,0)").alias("S"))


def trusted(limits: dict[str, DataFrame], scratch: Scratch) -> dict[str, DataFrame]:
    """Limits put by, of the edges that have any; what else there is will be counted. One
    job looks at all."""
    if not limits:
        return {}
    counts = [d.agg(F.lit(a).alias("alias"), F.count(F.lit(1)).alias("n")) for a, d in limits.items()]
    some = {r.alias for r in reduce(DataFrame.unionByName, counts).collect() if r.n}
    return {a: scratch.put(d) for a, d in limits.items() if a in some}


@dataclass
class Explorer:
    """State of the sampler: the trusted limits by edge (none for edges where nothing is
    trusted), what has been counted of whole edges, and counters."""

    query: JoinQuery
    tree: JoinTree
    rng: Rng
    limits: dict[str, DataFrame]
    scratch: Scratch
    violations: int = 0
    w0: int = 0
    root_size: int = 1
    root_rows: DataFrame | None = None
    improving: bool = True
    raised: int = 0
    visited: dict = field(default_factory=dict)
    history: list = field(default_factory=list)
    counts: dict[str, DataFrame] = field(default_factory=dict)

    def whole(self, alias: str) -> DataFrame:
        """(keys, S): exact results below all keys on the edge to alias, kept. All rows of the
        root are counted below an edge without limits, and later levels, rounds and samples
        look up what they need of that."""
        if alias not in self.counts:
            self.counts[alias] = keep(_summed(self.query.narrow(alias), self.tree, alias, self.whole))
        return self.counts[alias]

    def looked_up(self, alias: str, g: str) -> bool:
        return g not in self.limits and (alias == self.tree.root or g in self.counts)

    def put_twice_read(self, rows: DataFrame, alias: str) -> DataFrame:
        """rows to be weighed: written if weighing reads them for their keys and again."""
        return rows if all(self.looked_up(alias, g) for g in self.tree.children(alias)) else self.scratch.put(rows)

    def weigh_rows(self, rows: DataFrame, alias: str) -> DataFrame:
        """rows with a flag exact -> for each child g: B_g and exact_g, and W. Under a key
        counted exactly everything is exact, else limits serve where they are trusted."""
        w = F.lit(1).cast("decimal(38,0)")
        for g in self.tree.children(alias):
            keys = self.tree.keys[g]
            if g not in self.limits:
                s = self.whole(g) if self.looked_up(alias, g) else exact_below(self.query, self.tree, g, rows.select(*keys).distinct())
                rows = rows.join(s.withColumnRenamed("S", f"B_{g}"), keys).withColumn(f"exact_{g}", F.lit(True))
                w = (w * F.col(f"B_{g}")).cast("decimal(38,0)")
                continue
            lim = self.limits[g].select(*keys, F.col("B").cast("decimal(38,0)").alias("_L"))
            rows = rows.join(lim, keys, "left").withColumn("_L", F.when(~F.col("exact"), F.col("_L")))
            need = rows.filter("_L is null").select(*keys).distinct()
            s = exact_below(self.query, self.tree, g, need).withColumnRenamed("S", "_S")
            rows = rows.join(s, keys, "left").withColumn(f"B_{g}", F.coalesce("_L", "_S", F.lit(0).cast("decimal(38,0)"))).withColumn(f"exact_{g}", F.col("_L").isNull()).drop("_L", "_S")
            w = (w * F.col(f"B_{g}")).cast("decimal(38,0)")
        return rows.withColumn("W", w).filter("W > 0")

    def repair(self) -> int:
        """Raises limits below their children's total weight to it, from the leaves up, so
        that every limit holds before the first round. Returns how many were raised."""
        raised = 0
        for a in [x for x in self.tree.postorder() if x in self.limits and self.tree.children(x)]:
            keys, lim = self.tree.keys[a], self.limits[a]
            rows = self.scratch.put(self.query.narrow(a).join(lim.select(*keys), keys, "left_semi").withColumn("exact", F.lit(False)))
            total = self.weigh_rows(rows, a).groupBy(*keys).agg(F.sum("W").cast("decimal(38,0)").alias("_T"))
            new = lim.join(total, keys, "left").withColumn("_up", F.coalesce(F.col("_T") > F.col("B"), F.lit(False)))
            new = self.scratch.put(new.withColumn("B", F.when(F.col("_up"), F.col("_T")).otherwise(F.col("B").cast("decimal(38,0)"))).drop("_T"))
            raised += new.filter("_up").count()
            self.limits[a] = new.drop("_up")
        return raised

    def improve(self) -> None:
        """Between rounds: at the keys that walks have visited, the children's total weight
        replaces a larger limit, and at those that many have passed, so does the upper
        limit of what the share of completed walks says. Weights change for later rounds
        only."""
        for a, (visited, done) in self.visited.items():
            keys = self.tree.keys[a]
            if not self.tree.children(a) or a not in self.limits:
                continue
            lim = self.limits[a].withColumn("B", F.col("B").cast("decimal(38,0)"))
            seen = visited.groupBy(*keys).agg(F.min("_T").alias("_T"))
            passed = visited.groupBy(*keys).agg(F.sum("n").alias("n")).join(done.groupBy(*keys).agg(F.count(F.lit(1)).alias("done")), keys, "left").fillna(0, ["done"]).filter(F.col("n") >= FEEDBACK_WALKS)
            low = feedback(lim, keys, passed).join(seen, keys, "left")
            self.limits[a] = self.scratch.put(low.withColumn("B", F.least(F.col("B"), F.coalesce("_T", F.col("B"))).cast("decimal(38,0)")).drop("_T"))
        self.repair()

    def run(self, rounds: Callable) -> SampleResult:
        """rounds(draw(round, n), W0) -> a result of several rounds. Limits are repaired
        first and improved between rounds; should one break all the same, every round
        drawn with it is thrown away, and other walks are drawn."""
        spark, base = self.query.rels[0].df.sparkSession, 0
        self.raised = self.repair()
        while True:
            self.start()
            found, self.history = [], []

            def one(round_no: int, n: int, found=found, base=base) -> DataFrame:
                if round_no and self.improving and self.limits:
                    self.improve()
                    self.start()
                df, bad = self.draw_round(base + round_no, n, spark)
                found.append(bad)
                self.history.append((n, self.w0))
                return df

            out = rounds(one, self.w0)
            worst = self.distrust(found)
            self.violations += worst
            if not worst:
                break
            base += 1000
        if len({w for _, w in self.history}) > 1 and out.walks:
            # rounds start from different weights: their harmonic mean makes the size estimate unbiased
            out.w0 = round(out.w0 // self.history[0][1] * out.walks / sum(n / w for n, w in self.history))
        out.extra |= {"violations": self.violations, "raised": self.raised, "w0_by_round": [w for _, w in self.history]}
        return out

    def start(self) -> None:
        rows = self.query.narrow(self.tree.root).withColumn("exact", F.lit(False))
        self.root_rows = self.scratch.put(self.weigh_rows(self.put_twice_read(rows, self.tree.root), self.tree.root))
        got = self.root_rows.agg(F.coalesce(F.sum("W"), F.lit(0)), F.count(F.lit(1))).first()
        self.w0, self.root_size = int(got[0]), max(1, got[1])

    def draw_round(self, round_no: int, n: int, spark: SparkSession) -> tuple[DataFrame, dict[str, DataFrame]]:
        """(accepted walks, keys whose limit is below their children's weight)."""
        tree, rng = self.tree, self.rng
        bad: dict[str, DataFrame] = {}
        passed: dict[str, DataFrame] = {}
        out = numbered(spark, n, round_no)
        for a in tree.preorder():
            keys = tree.keys.get(a, [])
            if a == tree.root:
                rows, size = self.root_rows, self.root_size
                out = out.withColumn("_B", big(self.w0))
                totals = None
            else:
                out = self.scratch.put(out)  # this level reads it for the keys it occupies and again for the walks
                occupied = out.select(*keys, F.col(f"exact_{a}").alias("exact")).distinct()
                rows = self.scratch.put(self.weigh_rows(self.put_twice_read(self.query.narrow(a).join(F.broadcast(occupied) if n <= FEW_WALKS else occupied, keys), a), a))
                totals = rows.groupBy(*keys, "exact").agg(F.sum("W").cast("decimal(38,0)").alias("_T"), F.count(F.lit(1)).alias("_d"))
                out = out.withColumnRenamed(f"B_{a}", "_B").withColumnRenamed(f"exact_{a}", "exact").join(totals, [*keys, "exact"])
                if a in self.limits:  # what is counted is no less than its children's total
                    bad[a] = out.filter("_T > _B").select(*keys).distinct()
                    passed[a] = out.filter("not exact").groupBy(*keys).agg(F.min("_T").alias("_T"), F.count(F.lit(1)).alias("n"))
            x = below(rng.mode, F.col("_B"), F.lit(rng.seed), F.col("round"), F.col("walk"), F.lit(a), wide=True)
            out = out.withColumn("_x", x)
            by = [*keys, "exact"] if keys else []
            total, d = (big(self.w0), F.lit(size).cast("long")) if totals is None else (F.col("_T"), F.col("_d"))
            out = out.filter(F.col("_x") < total).withColumn("_bucket", bucket_of(F.col("_x"), total, d))
            placed = running_total(rows, by, [F.col(f"rid_{a}")], "W", "lo", chunk_by=None if by else F.pmod(F.xxhash64(f"rid_{a}"), F.lit(size // 100_000 + 1))).withColumn("hi", (F.col("lo") + F.col("W")).cast("decimal(38,0)"))
            if totals is not None:
                placed = placed.join(totals, by)
            spread = F.sequence(bucket_of(F.col("lo"), total, d), bucket_of(F.col("hi") - 1, total, d))
            carried = [c for g in tree.children(a) for c in (f"B_{g}", f"exact_{g}")]
            guide = placed.select(*by, F.explode(spread).alias("_bucket"), "lo", "hi", f"rid_{a}", *[c for c in self.query.attrs[a] if c not in keys], *carried)
            out = out.drop("_B", "_T", "_d", *([] if by else ["exact"])).join(guide, [*by, "_bucket"]).filter("_x >= lo and _x < hi").drop("_x", "_bucket", "lo", "hi", "exact")
        self.visited = {a: (v, out.select(*tree.keys[a])) for a, v in passed.items()}
        return out, bad

    def distrust(self, rounds: list[dict[str, DataFrame]]) -> int:
        """Drops the limits of the keys that any round found too low; they are counted
        exactly from now on. One job looks at all of them."""
        parts = [keys.agg(F.lit(a).alias("alias"), F.count(F.lit(1)).alias("n")) for bad in rounds for a, keys in bad.items()]
        if not parts:
            return 0
        wrong = {r.alias: r.n for r in reduce(DataFrame.unionByName, parts).groupBy("alias").agg(F.sum("n").alias("n")).filter("n > 0").collect()}
        for bad in rounds:
            for a, keys in bad.items():
                if a in wrong:
                    self.limits[a] = self.scratch.put(self.limits[a].join(keys, self.tree.keys[a], "left_anti"))
        return sum(wrong.values())


def feedback(limits: DataFrame, keys: list[str], passed: DataFrame, frozen: str = "B", z: float = Z) -> DataFrame:
    """Shrinks limits by the guided walks: passed has (keys, n, done), how many walks
    drew at the key and how many of them were completed; done/n of the frozen bound
    estimates the results below, and its upper limit may replace the bound."""
    p = F.col("done") / F.col("n")
    share = F.least(F.lit(1.0), p + z * F.sqrt(p * (1 - p) / F.col("n")) + z * z / F.col("n"))
    value, old = F.col(frozen).cast("double") * share, F.col(frozen).cast("decimal(38,0)")
    upper = F.when(value < float(1 << 62), F.ceil(value).cast("decimal(38,0)")).otherwise(old)
    return limits.join(passed, keys, "left").withColumn(frozen, F.when(F.col("n") > 0, F.least(old, upper)).otherwise(old)).drop("n", "done")


def sample(query: JoinQuery, tree: JoinTree, k: int, rng: Rng, pilots: int | None = None, theta: int = THETA, z: float = Z, pos: Positions | None = None) -> SampleResult:
    """k results by online exploration. extra: limits trusted, violations, and the
    pilot's estimate of the join's size."""
    spark = query.rels[0].df.sparkSession
    own = pos is None
    pos = pos or position_index(query, tree, with_degrees=True)
    n = pilots or max(2_000, min(1_000_000, k))
    scratch = Scratch(spark)
    walked = scratch.put(pilot(pos, numbered(spark, n, -1), Rng(rng.seed + 1, rng.mode), few(spark, n)))
    limits = {a: scratch.put(df) for a, df in confidence_bounds(pos, walked, theta, z).items()}
    guess = size_estimate(pos, walked).first()
    ex = Explorer(query, tree, rng, limits, scratch)
    out = ex.run(lambda one, w0: collect(k, one, w0, min(1.0, max(guess["estimate"] or 0.0, 1.0) / w0) if w0 else None))
    out.extra |= {"pilot_estimate": guess["estimate"], "half_width": guess["half_width"], "limits": limits}
    if own:
        pos.release()
    return out
