"""Duplicate-insensitive synopses as packed columns: bit-vector counts and sums, and slot minima that keep a relative error."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meshagg.functions.draws import digest, digest_sql, draw, part, part_sql

#: Number of 32-bit maps; two are packed into one BIGINT column.
MAPS, WIDTH, PHI = 40, 32, 0.77351
COLUMNS = [f"s{i}" for i in range(MAPS // 2)]


def _level(x: Column) -> Column:
    """Leading zeros of a 32-bit number: geometric with ratio one half."""
    return F.when(x == 0, 31).otherwise(31 - F.floor(F.log2(x))).cast("int")


def _shift(bits: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), bits)


def fm_count(*key) -> list[Column]:
    """The synopsis of one unit: a bit at a geometric place in each map; four maps share a digest."""
    out = []
    for c in range(MAPS // 2):
        hexes = digest("fm", c // 2, *key)
        low, high = (_level(part(hexes, 2 * (c % 2) + h)) for h in (0, 1))
        out.append(_shift(low).bitwiseOR(_shift(high + 32)).alias(COLUMNS[c]))
    return out


def fm_sum(weight: Column, *key) -> list[Column]:
    """The synopsis of a whole number: what the OR of that many units would look like, bit by bit, at a cost that doesn't depend on it.

    Bit i of a map is set with probability 1 - (1 - 2^-(i+1))^weight, independently, so the OR of the synopses of two
    numbers has the law of that of their sum. All 32 bits of a map are drawn. Negative weights are not allowed; zero gives
    the empty synopsis.
    """
    drawn = F.transform(F.sequence(F.lit(0), F.lit(WIDTH - 1)), lambda i: F.struct(i.alias("i"), F.pow(1 - F.pow(F.lit(2.0), -(i + 1)), weight).alias("miss"), F.array(*[digest("fs", q, i, *key) for q in range(MAPS // 4)]).alias("hexes")))

    def one(c: int) -> Column:
        def step(acc, x):
            put = lambda h: F.when(part(x["hexes"][c // 2], 2 * (c % 2) + h) / 4294967296.0 >= x["miss"], _shift(x["i"] + 32 * h)).otherwise(F.lit(0).cast("long"))
            return acc.bitwiseOR(put(0)).bitwiseOR(put(1))

        return F.aggregate(drawn, F.lit(0).cast("long"), step)

    return [one(c).alias(COLUMNS[c]) for c in range(MAPS // 2)]


def sum_synopses(rows: DataFrame, weight: str, by: tuple[str, ...], *key, replay: bool = True) -> DataFrame:
    """Fused ``fm_sum`` synopses of the rows of each group: a row a bit, so that the draws stay in generated code, and one OR.

    Without ``replay`` the draws come from a 64-bit hash, which costs a tenth but which other engines don't have.
    """
    bit = F.col("_bit")
    bits = rows.withColumn("_bit", F.explode(F.sequence(F.lit(0), F.lit(WIDTH - 1)))).withColumn("_miss", F.pow(1 - F.pow(F.lit(2.0), -(bit + 1)), F.col(weight)))
    cols = []
    for c in range(MAPS // 2):
        hexes = digest("fs", c // 2, bit, *key)
        both = F.xxhash64(F.lit(c), bit, *[k if isinstance(k, Column) else F.lit(k) for k in key])
        drawn = [part(hexes, 2 * (c % 2) + h) for h in (0, 1)] if replay else [both.bitwiseAND(F.lit(2**32 - 1)), F.shiftrightunsigned(both, 32)]
        put = lambda h, drawn=drawn: F.when(drawn[h] / 4294967296.0 >= F.col("_miss"), _shift(bit + 32 * h)).otherwise(F.lit(0).cast("long"))
        cols.append(put(0).bitwiseOR(put(1)).alias(COLUMNS[c]))
    return bits.select(*by, *cols).groupBy(*by).agg(*fm_fuse())


def fm_fuse() -> list[Column]:
    """Fusion: OR, which is commutative, associative and idempotent."""
    return [F.bit_or(c).alias(c) for c in COLUMNS]


def _ones(x: Column) -> Column:
    """Trailing one bits."""
    return F.bit_count(x.bitwiseAND(F.bitwise_not(x + 1)))


def _runs() -> list[Column]:
    mask = F.lit(2**32 - 1)
    return [_ones(x) for c in COLUMNS for x in (F.col(c).bitwiseAND(mask), F.shiftrightunsigned(c, 32))]


def fm_estimate(combine: str = "mean_exponent") -> Column:
    """The number a synopsis stands for; averaging exponents is unbiased, averaging the 40 estimates is kept as the literal variant. An empty synopsis is 0."""
    runs = _runs()
    if combine == "mean_exponent":
        value = F.pow(F.lit(2.0), sum(runs[1:], runs[0]) / len(runs)) / PHI
    else:
        powers = [F.pow(F.lit(2.0), r) for r in runs]
        value = sum(powers[1:], powers[0]) / len(runs) / PHI
    empty = F.col(COLUMNS[0]) == 0
    for c in COLUMNS[1:]:
        empty = empty & (F.col(c) == 0)
    return F.when(empty | F.col(COLUMNS[0]).isNull(), 0.0).otherwise(value)


def fm_estimate_of(maps: Column) -> Column:
    """The estimate of the first ``maps`` maps only."""
    used = [F.when(F.lit(i) < maps, r).otherwise(0) for i, r in enumerate(_runs())]
    return F.pow(F.lit(2.0), sum(used[1:], used[0]) / maps) / PHI


def rle_bits() -> Column:
    """Bits of the 40 maps after run-length encoding: a map is its run of ones, a 5-bit length, and the bits after it up to the last one, length and bits."""
    parts = []
    mask = F.lit(2**32 - 1)
    for c in COLUMNS:
        for x in (F.col(c).bitwiseAND(mask), F.shiftrightunsigned(c, 32)):
            size = F.when(x == 0, 0).otherwise(F.floor(F.log2(x)) + 1)
            parts.append(10 + F.greatest(F.lit(0), size - _ones(x)))
    return sum(parts[1:], parts[0]).cast("long")


def slots_for(eps: float) -> int:
    return math.ceil(1 / eps**2) + 2


def _slot(weight: Column, i, *key, grain: float = 0.0) -> Column:
    w = F.when(weight > 0, -F.log1p(-draw("wm", i, *key)) / weight)
    return F.exp(F.round(F.log(w) / grain) * grain) if grain else w


def weighted_min(weight: Column, k: int, *key) -> list[Column]:
    """Accuracy-preserving addition: per slot an exponential draw over the weight; fusion is the minimum, which keeps the relative error near 1 / sqrt(k - 2) however often it is applied."""
    return [_slot(weight, i, *key).alias(f"w{i}") for i in range(k)]


def min_slots(weight: Column, k: int, *key, grain: float = 0.0) -> Column:
    """The same as an array. With ``grain`` a slot is one of the powers of exp(grain), so that a byte holds it; minima keep to the grid."""
    return F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: _slot(weight, i, *key, grain=grain))


def weighted_min_estimate(k: int) -> Column:
    cols = [F.col(f"w{i}") for i in range(k)]
    return F.coalesce((k - 1) / sum(cols[1:], cols[0]), F.lit(0.0))


def fm_count_sql(*key: str) -> list[str]:
    lead = lambda x: f"(CASE WHEN {x} = 0 THEN 31 ELSE 31 - floor(log2({x}))::BIGINT END)"
    out = []
    for c in range(MAPS // 2):
        hexes = digest_sql("'fm'", str(c // 2), *key)
        low, high = (lead(part_sql(hexes, 2 * (c % 2) + h)) for h in (0, 1))
        out.append(f"((1::BIGINT << {low}) | (CASE WHEN {high} = 31 THEN (-9223372036854775808)::BIGINT ELSE 1::BIGINT << ({high} + 32) END)) AS {COLUMNS[c]}")
    return out


def fm_sum_sql(weight: str, *key: str) -> list[str]:
    out = []
    for c in range(MAPS // 2):
        hexes = digest_sql("'fs'", str(c // 2), "i", *key)
        low, high = (f"list_sum(list_transform(range({WIDTH}), lambda i: CASE WHEN {part_sql(hexes, 2 * (c % 2) + h)} / 4294967296.0 >= pow(1 - pow(2.0, -(i + 1)), {weight}) THEN 1::BIGINT << i::INT ELSE 0 END))::BIGINT" for h in (0, 1))
        out.append(f"((CASE WHEN {high} >= 2147483648 THEN {high} - 4294967296 ELSE {high} END) * 4294967296 + {low}) AS {COLUMNS[c]}")
    return out


def _runs_sql() -> list[str]:
    ones = lambda x: f"bit_count({x} & ~({x} + 1))::INT"
    return [ones(x) for c in COLUMNS for x in (f"({c} & 4294967295)", f"(({c} >> 32) & 4294967295)")]


def fm_estimate_sql(combine: str = "mean_exponent") -> str:
    runs = _runs_sql()
    if combine == "mean_exponent":
        return f"pow(2.0, ({' + '.join(runs)}) / {float(MAPS)}) / {PHI}"
    return f"({' + '.join(f'pow(2.0, {r})' for r in runs)}) / {MAPS} / {PHI}"


def fm_estimate_of_sql(maps: str) -> str:
    return f"pow(2.0, ({' + '.join(f'CASE WHEN {i} < {maps} THEN {r} ELSE 0 END' for i, r in enumerate(_runs_sql()))}) / ({maps})) / {PHI}"


def rle_bits_sql() -> str:
    maps = [x for c in COLUMNS for x in (f"({c} & 4294967295)", f"(({c} >> 32) & 4294967295)")]
    return " + ".join(f"10 + greatest(0, (CASE WHEN {x} = 0 THEN 0 ELSE floor(log2({x}))::BIGINT + 1 END) - {r})" for x, r in zip(maps, _runs_sql(), strict=True))
