"""Mixing sources to target weights by cube-method balanced sampling.

Every source gets a target number of words (water-filling by weight under a cap of `most` times
its size).  A document of a source with target / size = c + f is taken c times for certain and
once more with inclusion probability f.  Those fractional parts are settled by the cube method:
the vector of inclusion probabilities walks inside the null space of two balancing equations, the
token total and the document total, until all but two or three units are 0 or 1.

A source is cut into hashed blocks that walk independently; the units a block leaves undecided
form the (thousands of times smaller) input of the next level, and so on until a source has one
block, whose last units are the landing problem: the 0/1 choice nearest to the token total among
all choices for at most LANDING + 3 units.

One row of totals for each source is brought to the driver and broadcast; more than MOST_SOURCES
sources are an error.

Edge cases: null text has size 0; a null source is a source of its own, ordered last; sources
without words have target 0 and nothing is taken; repeated rows are separate units, and a null
doc_id is a unit like any other; an empty table gives an empty result; further columns are
ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from farspread.llm.frames import group_tables, pick, stored, text_digest

WORD = r"[^\x20\x09-\x0D]+"
BLOCK_ROWS = 20_000
TINY = 1e-9
#: Units that a source's last block keeps for the landing problem (it tries 2**(LANDING + 3) choices at most).
LANDING = 10
#: Sources beyond which the table of totals would no longer be small.
MOST_SOURCES = 1 << 18


def water_fill(sizes: list[int], weights: list[float], most: float) -> list[float]:
    """Shares of the total by weight, none above `most` times its size; the excess is reshared."""
    total, n = float(sum(sizes)), len(sizes)
    out, open_ = [0.0] * n, list(range(n))
    while open_:
        left = total - sum(out[i] for i in range(n) if i not in set(open_))
        w = sum(weights[i] for i in open_)
        over = [i for i in open_ if left * weights[i] / w > most * sizes[i]]
        if not over:
            for i in open_:
                out[i] = left * weights[i] / w
            break
        for i in over:
            out[i] = most * float(sizes[i])
        open_ = [i for i in open_ if i not in set(over)]
    return out


def flight(p: list[float], x: list[float], rng: np.random.Generator) -> list[float]:
    """Walk inclusion probabilities p until at most three are fractional, holding sum(p) and sum(p*x)."""
    p = list(p)
    waiting = [i for i, v in enumerate(p) if TINY < v < 1 - TINY]
    waiting.reverse()
    active: list[int] = []
    coins = iter(rng.random(3 * len(waiting) + 8).tolist())
    while True:
        while waiting and len(active) < 3:
            active.append(waiting.pop())
        if len(active) < 2:
            return p
        if len(active) == 3:
            a, b, c = active
            u = (x[b] - x[c], x[c] - x[a], x[a] - x[b])
            if u == (0.0, 0.0, 0.0):
                u = (1.0, -1.0, 0.0)
        elif x[active[0]] == x[active[1]]:
            u = (1.0, -1.0)
        else:
            return p
        up = down = float("inf")
        for k, v in zip(active, u):
            if v > 0:
                up, down = min(up, (1 - p[k]) / v), min(down, p[k] / v)
            elif v < 0:
                up, down = min(up, -p[k] / v), min(down, (p[k] - 1) / v)
        step = up if next(coins) * (up + down) < down else -down
        for k, v in zip(active, u):
            q = p[k] + step * v
            p[k] = 0.0 if q < TINY else 1.0 if q > 1 - TINY else q
        active = [k for k in active if 0.0 < p[k] < 1.0]


def landing(p: list[float], x: list[float]) -> list[float]:
    """0/1 values for the last fractional units, nearest to their token and then document totals."""
    at = [i for i, v in enumerate(p) if TINY < v < 1 - TINY]
    out = [float(round(v)) for v in p]
    if at:
        choice = (np.arange(1 << len(at))[:, None] >> np.arange(len(at))) & 1
        sizes, share = np.array([x[i] for i in at]), np.array([p[i] for i in at])
        words = np.abs(choice @ sizes - share @ sizes)
        best = np.lexsort((np.abs(choice.sum(axis=1) - share.sum()), np.round(words, 6)))[0]
        for i, v in zip(at, choice[best]):
            out[i] = float(v)
    return out


def mix(docs: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), most: float = 3.0, block_rows: int = BLOCK_ROWS, seed: int = 42) -> DataFrame:
    """One row per input row: doc_id, source, size, source_size, target, copies, digest (of the text), taken."""
    spark = docs.sparkSession
    sized = stored(spark, pick(docs, "doc_id", "text", "source").select("doc_id", "source", F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("bigint").alias("size"), text_digest(F.col("text")).alias("digest")), "sizes")
    totals = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n")).limit(MOST_SOURCES + 1).collect()
    if len(totals) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    totals = sorted(totals, key=lambda r: (r["source"] is None, (r["source"] or "").encode()))
    targets = water_fill([r["source_size"] for r in totals], [weights[i % len(weights)] for i in range(len(totals))], most)
    plan = [
        (r["source"], r["source_size"], t, *divmod(t / r["source_size"] if r["source_size"] else 0.0, 1.0), -(-r["n"] // block_rows))
        for r, t in zip(totals, targets)
    ]
    table = spark.createDataFrame(plan, "src string, source_size bigint, target double, whole double, part double, blocks bigint")
    # one row per source, of which there are at most MOST_SOURCES
    units = sized.join(F.broadcast(table), sized["source"].eqNullSafe(table["src"])).select(
        "doc_id", "source", "size", "source_size", "target", F.col("whole").cast("bigint").alias("whole"), F.col("part").alias("p"),
        F.xxhash64(F.lit(seed), "doc_id", "size").alias("coin"), "blocks", "digest",
    )
    schema = "doc_id bigint, source string, size bigint, source_size bigint, target double, whole bigint, p double, coin bigint, blocks bigint, digest bigint"
    done, level = [], 0
    while True:
        slot = F.pmod(F.xxhash64(F.lit(level), "coin"), F.col("blocks"))
        walked = stored(spark, group_tables(units.withColumn("slot", slot), ["source", "slot"], _walk(seed, level), schema), f"walk{level}")
        fractional = F.col("p").between(TINY, 1 - TINY)
        done.append(walked.where(~fractional))
        left = walked.where(fractional)
        if all(row[5] <= 1 for row in plan):
            break
        # at most three units of each block are left, so the next level needs that many fewer blocks
        plan = [(*row[:5], max(1, min(row[5] // 2, -(-3 * row[5] // block_rows))) if row[5] > 1 else 0) for row in plan]
        again = spark.createDataFrame([(row[0], row[5]) for row in plan], "src string, next bigint")
        units = left.join(F.broadcast(again), left["source"].eqNullSafe(again["src"])).drop("src", "blocks").withColumnRenamed("next", "blocks").select(*walked.columns)
        level += 1
    out = done[0]
    for part in done[1:]:
        out = out.unionByName(part)
    copies = (F.col("whole") + F.round("p").cast("bigint")).alias("copies")
    return out.select("doc_id", "source", "size", "source_size", "target", copies, "digest").withColumn("taken", F.col("copies") * F.col("size"))


def _walk(seed: int, level: int):
    def run(table: pa.Table) -> dict:
        ids = table["doc_id"].fill_null(-1).to_numpy()
        coin, size = table["coin"].to_numpy(), table["size"].to_numpy()
        order = np.lexsort((table["digest"].to_numpy(), size, ids, coin))
        table = table.take(pa.array(order))
        x = [float(v) for v in size[order]]
        key = [seed & 0xFFFF, level, int(coin[order[0]]) & 0x7FFFFFFF, len(order)]
        p, rng = table["p"].to_pylist(), np.random.Generator(np.random.PCG64(key))
        if table["blocks"][0].as_py() > 1:
            p = flight(p, x, rng)
        else:
            # a few units wait for the landing, so that its choices come close to the totals
            p = p[:LANDING] + flight(p[LANDING:], x[LANDING:], rng)
            p = landing(p, x)
        return {n: p if n == "p" else table[n] for n in table.column_names if n != "slot"}

    return run


def apply_mix(docs: DataFrame, **options) -> DataFrame:
    """The rows taken at least once, all columns kept, with size, source_size, target, copies, taken.

    Where the input has a column of such a name, it stays and the new one is called mix_<name>.
    """
    have = {c.lower() for c in docs.columns}
    named = {c: c if c not in have else f"mix_{c}" for c in ("size", "source_size", "target", "copies", "taken")}
    if clash := have & {v for k, v in named.items() if v != k}:
        raise ValueError(f"columns {sorted(clash)} are taken")
    # rows with equal doc_id, text and source are separate units, numbered where there are several
    m = mix(docs, **options).groupBy(F.col("doc_id").alias("__id"), F.col("digest").alias("__text"), F.col("source").alias("__source"))
    m = m.agg(*[F.max(c).alias(f"__{c}") for c in ("size", "source_size", "target")], F.sort_array(F.collect_list("copies"), False).alias("__all")).where(F.col("__all")[0] > 0)
    both = docs.join(m, docs["doc_id"].eqNullSafe(m["__id"]) & (text_digest(docs["text"]) == m["__text"]) & docs["source"].eqNullSafe(m["__source"]))
    nth = F.row_number().over(Window.partitionBy("__id", "__text", "__source").orderBy("__size"))
    one = both.where(F.size("__all") == 1).withColumn("__copies", F.col("__all")[0])
    more = both.where(F.size("__all") > 1).withColumn("__nth", nth).withColumn("__copies", F.get("__all", F.col("__nth") - 1)).drop("__nth")
    out = one.unionByName(more).where("__copies > 0").withColumn("__taken", F.col("__copies") * F.col("__size"))
    return out.select(*docs.columns, *[F.col(f"__{k}").alias(v) for k, v in named.items()])
