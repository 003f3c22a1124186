"""Counter-based coins: integers in [0, 2^31-1) that depend on seed, sample, edge and tag alone.

A coin is a pure function of its arguments, so any partitioning, engine or order of visits draws the same worlds. All
arithmetic is on BIGINT and stays below 2^63 for ids and samples below 2^48; the same integers come out of Spark
columns, NumPy and DuckDB.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

#: Modulus, multipliers and the two bases of the mixer.
M, MUL_H, MUL_X, ADD, MUL_F = 2147483647, 48271, 16807, 11, 40692
SEED, EDGE_BASE = 20241, 777
#: What a coin is drawn for.
TAG_IC, TAG_LT, TAG_ROOT, TAG_THRESHOLD, TAG_REDO, TAG_WEIGHT, TAG_LEVEL, TAG_MASS = 1, 2, 3, 4, 5, 7, 8, 9


def _long(x) -> Column:
    return F.lit(x).cast("long") if isinstance(x, int) else x.cast("long")


def _step(h, x) -> Column:
    return (_long(h) * F.lit(MUL_H).cast("long") + _long(x) * F.lit(MUL_X).cast("long") + F.lit(ADD).cast("long")) % F.lit(M).cast("long")


def _fold(h: Column) -> Column:
    return (h.bitwiseXOR(F.shiftright(h, 15)) * F.lit(MUL_F).cast("long")) % F.lit(M).cast("long")


def _fold_int(h: int) -> int:
    return (h ^ (h >> 15)) * MUL_F % M


def _step_int(h: int, x: int) -> int:
    return (h * MUL_H + x * MUL_X + ADD) % M


def sample_key_int(sid: int, tag: int, seed: int = SEED) -> int:
    return _fold_int(_step_int(_fold_int(_step_int(seed, tag)), sid))


def edge_key_int(a: int, b: int) -> int:
    return _fold_int(_step_int(_fold_int(_step_int(EDGE_BASE, a)), b))


def toss_int(skey: int, ekey: int) -> int:
    """A coin in plain Python, faster than NumPy on single numbers."""
    h = (skey * MUL_H + ekey * MUL_X + ADD) % M
    h = (h ^ (h >> 15)) * MUL_F % M
    return (h ^ (h >> 15)) * MUL_F % M


def sample_key(sid, tag: int, seed: int = SEED) -> Column:
    """The part of a coin that belongs to the sample; keep it as a column and reuse it."""
    return _fold(_step(_fold_int(_step_int(seed, tag)), sid))


def edge_key(a, b) -> Column:
    """The part of a coin that belongs to the edge (or, with ``b`` 0, to the node)."""
    return _fold(_step(_fold(_step(EDGE_BASE, a)), b))


def toss(skey: Column, ekey: Column) -> Column:
    """The coin of a sample's key and an edge's key."""
    return _fold(_fold(_step(skey, ekey)))


def coin_col(sid, a, b, tag: int, seed: int = SEED, fast: bool = False) -> Column:
    """A coin as one column; ``fast`` takes Spark's own hash instead, with other values and no twin outside Spark."""
    if fast:
        return F.pmod(F.xxhash64(F.lit(seed), F.lit(tag), _long(sid), _long(a), _long(b)), F.lit(M).cast("long"))
    return toss(sample_key(sid, tag, seed), edge_key(a, b))


def _np(x) -> np.ndarray:
    return np.asarray(x, np.int64)


def _fold_np(h: np.ndarray) -> np.ndarray:
    return (h ^ (h >> 15)) * MUL_F % M


def sample_key_np(sid, tag: int, seed: int = SEED) -> np.ndarray:
    return _fold_np((_fold_int(_step_int(seed, tag)) * MUL_H + _np(sid) * MUL_X + ADD) % M)


def edge_key_np(a, b) -> np.ndarray:
    inner = _fold_np((EDGE_BASE * MUL_H + _np(a) * MUL_X + ADD) % M)
    return _fold_np((inner * MUL_H + _np(b) * MUL_X + ADD) % M)


def toss_np(skey: np.ndarray, ekey: np.ndarray) -> np.ndarray:
    return _fold_np(_fold_np((skey * MUL_H + ekey * MUL_X + ADD) % M))


def coin_np(sid, a, b, tag: int, seed: int = SEED) -> np.ndarray:
    return toss_np(sample_key_np(sid, tag, seed), edge_key_np(a, b))


def _sql_step(h: str, x: str) -> str:
    return f"((CAST({h} AS BIGINT) * {MUL_H} + CAST({x} AS BIGINT) * {MUL_X} + {ADD}) % {M})"


def _sql_fold(h: str) -> str:
    return f"((xor({h}, ({h} >> 15)) * {MUL_F}) % {M})"


def sample_key_sql(sid: str, tag: int, seed: int = SEED) -> str:
    """DuckDB text of :func:`sample_key`."""
    return _sql_fold(_sql_step(str(_fold_int(_step_int(seed, tag))), sid))


def edge_key_sql(a: str, b: str) -> str:
    return _sql_fold(_sql_step(_sql_fold(_sql_step(str(EDGE_BASE), a)), b))


def toss_sql(skey: str, ekey: str) -> str:
    return _sql_fold(_sql_fold(_sql_step(skey, ekey)))


def coin_duckdb(sid: str, a: str, b: str, tag: int, seed: int = SEED) -> str:
    return toss_sql(sample_key_sql(sid, tag, seed), edge_key_sql(a, b))


def register(spark: SparkSession) -> None:
    """SQL functions ``coin_step, coin_fold, skey, ekey, coin`` for ad-hoc SQL in this session."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION coin_step(h BIGINT, x BIGINT) RETURNS BIGINT RETURN (h * {MUL_H} + x * {MUL_X} + {ADD}) % {M}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION coin_fold(h BIGINT) RETURNS BIGINT RETURN ((h ^ shiftright(h, 15)) * {MUL_F}) % {M}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION skey(s BIGINT, tag BIGINT) RETURNS BIGINT RETURN coin_fold(coin_step(coin_fold(coin_step({SEED}L, tag)), s))")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION ekey(a BIGINT, b BIGINT) RETURNS BIGINT RETURN coin_fold(coin_step(coin_fold(coin_step({EDGE_BASE}L, a)), b))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION coin(s BIGINT, a BIGINT, b BIGINT, tag BIGINT) RETURNS BIGINT RETURN coin_fold(coin_fold(coin_step(skey(s, tag), ekey(a, b))))")


def leapfrog(seed: int, workers: int, worker: int, count: int, rotate: int = 0) -> np.ndarray:
    """``count`` draws of one worker when a single sequence is dealt out in turn.

    The sequence is the multiplicative generator x -> 16807 x mod 2^31-1; worker t of T holds elements t, t + T, ...
    and gets from one to the next by a single multiplication with 16807^T. ``rotate`` shifts who holds which
    sub-sequence, as between consecutive visits.
    """
    lane = (worker + rotate) % workers
    jump = pow(MUL_X, workers, M)
    x = seed % M or 1
    x = x * pow(MUL_X, lane + 1, M) % M
    out = np.empty(count, np.int64)
    for i in range(count):
        out[i] = x
        x = x * jump % M
    return out
