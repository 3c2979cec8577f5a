"""Spans of regular-expression matches as native columns.

A text is cut at a pattern's matches; the lengths of pieces and matches alternate,
so their running sum gives each match's place in code points. All in one row:
nothing is shuffled and nothing runs outside the JVM.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_CHUNK = 128  # running sums append to arrays of this size at most, so long lists stay cheap


def running_sums(xs: Column) -> Column:
    """For an array of longs the array of the sums before each element."""
    n = F.ceil(F.size(xs) / F.lit(_CHUNK)).cast("int")
    chunks = F.when(n > 0, F.transform(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))), lambda i: F.slice(xs, i * _CHUNK + 1, _CHUNK))).otherwise(F.array().cast("array<array<bigint>>"))
    total = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + x)
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<bigint>").alias("outs"))
    offsets = F.aggregate(F.transform(chunks, total), start, lambda a, x: F.struct((a["at"] + x).alias("at"), F.concat(a["outs"], F.array(a["at"])).alias("outs")))["outs"]
    return F.flatten(
        F.transform(
            F.arrays_zip(chunks.alias("c"), offsets.alias("o")),
            lambda z: F.aggregate(
                z["c"], F.struct(z["o"].alias("at"), F.array().cast("array<bigint>").alias("outs")),
                lambda a, x: F.struct((a["at"] + x).alias("at"), F.concat(a["outs"], F.array(a["at"])).alias("outs")),
            )["outs"],
        )
    )


NO_SPANS = "array<struct<s:bigint,e:bigint,m:string>>"


def add_spans(df: DataFrame, text: str, rules: dict[str, tuple]) -> DataFrame:
    """Adds for each rule name a column array<struct<s, e, m>> of the leftmost
    non-overlapping matches, in order, that pass. rules: name -> (trigger column,
    pattern, passes(match text)). A trigger must hold for every text with a match;
    patterns run twice on the rows where it holds and not at all on others.

    Three projections, so that no expression is evaluated more than once a row."""
    size = lambda x: F.char_length(x).cast("long")
    held = df.withColumns({f"_t_{k}": trigger for k, (trigger, _, _) in rules.items()})
    cut = held.withColumns(
        {f"_m_{k}": F.when(F.col(f"_t_{k}"), F.regexp_extract_all(text, F.lit(rx), F.lit(0))) for k, (_, rx, _) in rules.items()}
        | {f"_p_{k}": F.when(F.col(f"_t_{k}"), F.split(text, rx, -1)) for k, (_, rx, _) in rules.items()}
    )
    sized = cut.withColumns(
        {f"_l_{k}": F.when(F.col(f"_t_{k}"), F.transform(F.arrays_zip(F.col(f"_p_{k}").alias("p"), F.col(f"_m_{k}").alias("m")), lambda z: size(z["p"]) + F.coalesce(size(z["m"]), F.lit(0).cast("long")))) for k in rules}
    )
    placed = sized.withColumns({f"_b_{k}": F.when(F.col(f"_t_{k}"), running_sums(F.col(f"_l_{k}"))) for k in rules})

    def spans(k, keep):
        n = F.size(f"_m_{k}")
        rows = F.arrays_zip(F.slice(f"_p_{k}", F.lit(1), n).alias("p"), F.col(f"_m_{k}").alias("m"), F.slice(f"_b_{k}", F.lit(1), n).alias("b"))
        each = F.transform(rows, lambda z: F.struct((z["b"] + size(z["p"])).alias("s"), (z["b"] + size(z["p"]) + size(z["m"])).alias("e"), z["m"].alias("m")))
        return F.when(F.col(f"_t_{k}"), F.filter(each, lambda z: keep(z["m"]))).otherwise(F.array().cast(NO_SPANS))

    done = placed.withColumns({k: spans(k, keep) for k, (_, _, keep) in rules.items()})
    return done.drop(*[f"_{x}_{k}" for x in "tmplb" for k in rules])


def joined_spans(kinds: list[tuple[str, Column]]) -> Column:
    """'kind:start:end' by start, then by order of kinds, joined by commas."""

    def tagged(i: int, kind: str, spans: Column) -> Column:
        return F.transform(spans, lambda z: F.struct(z["s"].alias("s"), F.lit(i).alias("i"), F.concat_ws(":", F.lit(kind), z["s"], z["e"]).alias("t")))

    every = F.concat(*[tagged(i, k, c) for i, (k, c) in enumerate(kinds)])
    return F.array_join(F.transform(F.array_sort(every), lambda z: z["t"]), ",")
