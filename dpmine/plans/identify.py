"""Phase 1: how many candidates are frequent, and which, under differential privacy."""

from __future__ import annotations

import math
from bisect import bisect_right
from itertools import accumulate

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..frames import local
from ..functions import noise

#: Candidates up to which the round-by-round mode runs on the driver.
DRIVER_CAP = 1_000_000


def histogram(sup: DataFrame) -> list[tuple[int, int]]:
    """(support, candidates), rising; as many rows as there are different supports."""
    return [(r["s"], r["n"]) for r in sup.groupBy("s").agg(F.count(F.lit(1)).alias("n")).orderBy("s").collect()]


def probe_bound(n: int, probes: str = "sound") -> int:
    """Probes that bisection over n ranks is charged for. "sound": the most it can make; "printed": one less where n is a power of two."""
    if probes == "sound":
        return n.bit_length()
    if n < 2:
        raise ValueError("the printed bound has no noise for a single candidate")
    return math.ceil(math.log2(n))


def noisy_count_above(hist: list[tuple[int, int]], theta: float, eps: float | None, key: str, probes: str = "sound", tie: str = "ge") -> tuple[int, list[tuple[int, int, float]]]:
    """How many supports reach theta, by noisy bisection over rising ranks; and the probes (step, rank, noisy value). eps None: no noise (tests)."""
    ends = list(accumulate(n for _, n in hist))
    n = ends[-1] if ends else 0
    if not n:
        return 0, []
    scale = 0.0 if eps is None else probe_bound(n, probes) / eps
    low, high, trace = 0, n - 1, []
    while low <= high:
        mid = (low + high) // 2
        value = hist[bisect_right(ends, mid)][0] + (noise.laplace_at(f"{key}|{len(trace)}", scale) if scale else 0.0)
        trace.append((len(trace), mid, value))
        if tie == "printed" and value == theta:
            return n - mid, trace
        if value >= theta:
            high = mid - 1
        else:
            low = mid + 1
    return n - low, trace


def noisy_count_naive(sup: DataFrame, theta: float, eps: float, seed: int) -> DataFrame:
    """(n): candidates whose own noisy support reaches theta; each pays for all."""
    scale = sup.count() / eps
    return sup.withColumn("ns", F.col("s") + noise.laplace(noise.key_of(seed, "cnt", F.col("key")), scale)).where(F.col("ns") >= theta).agg(F.count(F.lit(1)).alias("n"))


def exp_pick(df: DataFrame, score: str, eps: float, sens: float, seed: int, tag: str, k: int = 1) -> DataFrame:
    """Exponential mechanism as the greatest score plus Gumbel noise: exact, and nothing overflows; k > 1 picks without replacement."""
    w = F.col(score) * (eps / (2 * sens)) + noise.gumbel(noise.key_of(seed, tag, F.col("key")))
    return df.withColumn("w", w).orderBy(F.desc("w"), "key").limit(k)


def select_plain(sup: DataFrame, n: int, eps_c: float, seed: int, tag: str = "plain") -> DataFrame:
    return exp_pick(sup, "s", eps_c / max(n, 1), 1, seed, tag, n).drop("w")


def select_marginal(sup: DataFrame, n: int, theta: float, eps_c: float, beta: float, seed: int, tag: str = "sel") -> DataFrame:
    """n picks with weight (exponential weight of the support) x (chance that its noisy support survives pruning); proved per pick."""
    if n == 0:
        return sup.limit(0)
    scale = 2 * n / (beta * eps_c)
    w = F.col("s") * ((1 - beta) * eps_c / (2 * n)) + noise.log_tail(F.lit(float(theta)) - F.col("s"), scale)
    return sup.withColumn("w", w + noise.gumbel(noise.key_of(seed, tag, F.col("key")))).orderBy(F.desc("w"), "key").limit(n).drop("w")


def select_printed(sup: DataFrame, n: int, theta: float, eps_c: float, beta: float, seed: int, tag: str = "prn", driver_cap: int = DRIVER_CAP) -> tuple[DataFrame, int]:
    """n rounds: fresh noise prunes, then one exponential pick among survivors. Returns (picks, rounds without survivor)."""
    spark, picked, empty = sup.sparkSession, [], 0
    if sup.limit(driver_cap + 1).count() <= driver_cap:
        picked, empty = printed_rows([(r["key"], r["size"], r["s"]) for r in sup.select("key", "size", "s").collect()], n, theta, eps_c, beta, seed, tag)
        return local(spark, picked, "key string, size int, s long"), empty
    scale, rate = 2 * n / (beta * eps_c), (1 - beta) * eps_c / (2 * n)
    for k in range(n):  # one aggregate a round; candidates stay where they are, picks are n rows at most
        left = sup.join(local(spark, [(r[0],) for r in picked], "key string"), "key", "left_anti") if picked else sup
        alive = left.where(F.col("s") + noise.laplace(noise.key_of(seed, tag, F.lit(str(k)), F.col("key")), scale) >= theta)
        w = F.col("s") * rate + noise.gumbel(noise.key_of(seed, tag + "g", F.lit(str(k)), F.col("key")))
        best = alive.agg(F.max_by(F.struct("key", "size", "s"), F.struct(w, "key")).alias("b")).first()["b"]
        if best is None:
            empty += 1
        else:
            picked.append(tuple(best))
    return local(spark, picked, "key string, size int, s long"), empty


Row = tuple[str, int, int]


def select_rows(rows: list[Row], n: int, weight, seed, tag: str) -> list[Row]:
    """The n rows of greatest weight(support) plus Gumbel noise: the driver's copy of the selections below DRIVER_CAP candidates."""
    best = sorted(rows, key=lambda r: (-(weight(r[2]) + noise.gumbel_at(noise.key_at(seed, tag, r[0]))), r[0]))
    return best[:n]


def plain_rows(rows: list[Row], n: int, eps_c: float, seed, tag: str = "plain") -> list[Row]:
    return select_rows(rows, n, lambda s: s * eps_c / (2 * max(n, 1)), seed, tag)


def marginal_rows(rows: list[Row], n: int, theta: float, eps_c: float, beta: float, seed, tag: str = "sel") -> list[Row]:
    if not n:
        return []
    scale, rate = 2 * n / (beta * eps_c), (1 - beta) * eps_c / (2 * n)
    return select_rows(rows, n, lambda s: s * rate + noise.log_tail_at(theta - s, scale), seed, tag)


def printed_rows(rows: list[Row], n: int, theta: float, eps_c: float, beta: float, seed, tag: str = "prn") -> tuple[list[Row], int]:
    """n rounds: fresh noise prunes, then one exponential pick among survivors. Returns (picks, rounds without survivor)."""
    left = {r[0]: r for r in rows}
    scale, rate, picked, empty = 2 * n / (beta * eps_c) if n else 0.0, (1 - beta) * eps_c / (2 * n) if n else 0.0, [], 0
    for k in range(n):
        alive = [x for x, r in left.items() if r[2] + noise.laplace_at(noise.key_at(seed, tag, str(k), x), scale) >= theta]
        if not alive:
            empty += 1
            continue
        picked.append(left.pop(max(alive, key=lambda x: (left[x][2] * rate + noise.gumbel_at(noise.key_at(seed, tag + "g", str(k), x)), x))))
    return picked, empty


def topk_threshold(sup: DataFrame, k: int, eps0: float, seed: int) -> float:
    """Noisy support of the k-th most frequent pattern; an order statistic changes by 1 with one record."""
    kth = sup.orderBy(F.desc("s"), "key").limit(k).agg(F.min("s")).first()[0]
    return noisy_kth(float(kth or 0), eps0, seed)


def noisy_kth(kth: float, eps0: float, seed) -> float:
    return kth + noise.laplace_at(noise.key_at(seed, "topk"), 1 / eps0)


def zeta(supports: DataFrame, max_size: int) -> DataFrame:
    """(size, s): greatest support of each size up to the public max_size, 0 where none."""
    sizes = supports.sparkSession.range(1, max_size + 1).select(F.col("id").cast("int").alias("size"))
    top = supports.groupBy("size").agg(F.max("s").alias("m"))
    return sizes.join(top, "size", "left").select("size", F.coalesce("m", F.lit(0).cast("long")).alias("s"))


def estimate_size_cap(zeta_rows: list[int], theta: float, eps1: float | None, seed: int) -> int:
    """zeta falls with size, so bisection counts the sizes that reach theta."""
    hist: dict[int, int] = {}
    for s in zeta_rows:
        hist[s] = hist.get(s, 0) + 1
    return noisy_count_above(sorted(hist.items()), theta, eps1, noise.key_at(seed, "cap"))[0]


def store_zeta(supports: DataFrame, max_size: int, path: str) -> None:
    """Keep zeta, which is counted offline once a database, as a table; never released."""
    zeta(supports, max_size).coalesce(1).write.mode("overwrite").parquet(path)


def stored_zeta(spark, path: str) -> list[int]:
    return [r["s"] for r in spark.read.parquet(path).orderBy("size").collect()]
