"""Mixing sources to target weights: exact block quotas, split down a multivariate-hypergeometric tree among output shards."""

from __future__ import annotations

import json
import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scenecut.llm.common import fresh_name, inline_table, row_hash, settled, word_array


def targets(sizes: list[tuple[str | None, int]], weights: tuple[int, ...] = (1, 2, 3), most: float = 3.0) -> dict[str | None, float]:
    """Words to take of each source. sizes: (source, words), by code point, null last, which is how weights repeat over them.

    Shares are by weight and sum to all words; a source stops at most times its own, and what is over goes to the rest by weight until
    none is above. A source without words gets none.
    """
    total = float(sum(n for _, n in sizes))
    out: dict[str | None, float] = {}
    rest = {s: float(weights[k % len(weights)]) for k, (s, n) in enumerate(sizes)}
    own = dict(sizes)
    left = total
    while rest:
        level = left / sum(rest.values())
        over = [s for s, w in rest.items() if level * w > most * own[s]]
        if not over:
            out |= {s: level * w for s, w in rest.items()}
            break
        for s in over:
            out[s] = most * own[s]
            left -= out[s]
            del rest[s]
    return out


def drawn(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """How many of n draws without replacement from good + bad are good. Below 10^9 numpy's sampler; above, which it refuses, inversion from the mode outwards
    by ratios of neighbouring chances: the same distribution at every size."""
    total = good + bad
    if not n or not good:
        return 0
    if total < 10**9:
        return int(rng.hypergeometric(good, bad, n))
    lo, hi = max(0, n - bad), min(n, good)
    mode = min(max((n + 1) * (good + 1) // (total + 2), lo), hi)
    log = lambda a, b: math.lgamma(a + 1) - math.lgamma(b + 1) - math.lgamma(a - b + 1)
    top = math.exp(log(good, mode) + log(bad, n - mode) - log(total, n))
    u = rng.random() - top
    up, down, p_up, p_down = mode, mode, top, top
    while u > 0 and (up < hi or down > lo):
        if up < hi:
            p_up *= (good - up) * (n - up) / ((up + 1) * (bad - n + up + 1))
            up += 1
            u -= p_up
            if u <= 0:
                return up
        if down > lo:
            p_down *= down * (bad - n + down) / ((good - down + 1) * (n - down + 1))
            down -= 1
            u -= p_down
            if u <= 0:
                return down
        if p_up + p_down < 1e-18:
            break
    return mode


def split_tree(quotas: list[int], shards: int, seed: int) -> np.ndarray:
    """(shards, sources) block counts whose columns sum to quotas and whose rows are all but equal.

    At each node the blocks of all its sources are dealt to its two halves without replacement: the left one's are a
    multivariate-hypergeometric draw, as if the blocks had been shuffled as one deck. Equal seeds, equal trees.
    """
    out = np.zeros((shards, len(quotas)), dtype=np.int64)
    nodes = [(0, shards, np.array(quotas, dtype=np.int64))]
    while nodes:
        lo, hi, blocks = nodes.pop()
        if hi - lo == 1:
            out[lo] = blocks
            continue
        mid = (lo + hi) // 2
        rng = np.random.default_rng([seed, lo, hi])
        total = int(blocks.sum())
        room, left = total * (mid - lo) // (hi - lo), np.zeros_like(blocks)
        for k, n in enumerate(blocks.tolist()):  # by conditional hypergeometric draws, a source at a time
            total -= n
            left[k] = drawn(rng, n, total, room)
            room -= int(left[k])
        nodes += [(lo, mid, left), (mid, hi, blocks - left)]
    return out


def mixed(
    docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), most: float = 3.0, shard_rows: int = 1_000_000, least_shards: int = 16, block_rows: int = 64, seed: int = 7, most_sources: int = 100_000, walks: int = 3, fits: int = 4
) -> DataFrame:
    """docs, its columns as they are, plus a struct column (the last; its name clashes with none): size, source_size LONG, target DOUBLE, copies INT, shards ARRAY<INT>.

    size: words; a null text has none. A source's rows are hashed, by all their columns, into blocks; the hash is the permutation. A source's sequence of blocks, over and over, up to its
    quota is dealt to the output shards by the splitting tree: each shard draws its run of it, so no block is drawn twice in one round. The quota is the
    last whole block within the target; what is then missing is taken row by row: the front of the next block, passing over up to `walks` rows that do not fit, then up to `fits` rows, the largest that fit and at last the nearest.
    shards: the shard of each copy of a row; copies: how many those are, never above most (rounded up), and none for rows of no words. Equal rows share their fate. Reruns agree.
    There is a shard for each shard_rows rows (least_shards at least) and eight blocks or more a shard, of block_rows rows or more, so shards grow with the table and the table of
    drawn blocks, which is broadcast, holds at most 8 * shards + sources rows.
    Null is a source like any other; an empty table gives none. A row for each source goes through the driver: beyond most_sources the call raises. No window is larger than a
    source's blocks or the rows of one block.
    """
    spark = docs.sparkSession
    name, sx = fresh_name(docs, "mix"), "sx"
    own = F.struct(F.size(word_array(F.col("text"))).cast("long").alias("size"), row_hash(docs, seed).alias("place"), F.col("source").cast("string").alias("source"))
    small = settled(docs.select(own.alias("m")).select("m.*"))
    per_source = small.groupBy("source").agg(F.sum("size").alias("words"), F.count("*").alias("n")).limit(most_sources + 1).collect()
    if len(per_source) > most_sources:
        raise ValueError(f"more than {most_sources} sources")
    per_source = sorted(per_source, key=lambda r: (r.source is None, (r.source or "").encode()))
    goal = targets([(r.source, r.words) for r in per_source], weights, most)
    n_rows = sum(r.n for r in per_source)
    shards = max(least_shards, -(-n_rows // shard_rows))
    per_block = max(block_rows, n_rows // (8 * shards))
    plan = []
    for k, r in enumerate(per_source):
        whole = int(goal[r.source] // r.words) if r.words else 0
        plan.append({"s": r.source, "sx": k, "source_size": r.words, "target": goal[r.source], "blocks": max(1, r.n // per_block), "whole": whole, "rest": goal[r.source] - whole * r.words})
    schema = "s string, sx int, source_size bigint, target double, blocks bigint, whole int, rest double"
    planned = lambda df, source, more="": df.join(F.broadcast(inline_table(spark, json.dumps(plan), schema + more)), source.eqNullSafe(F.col("s")))
    block_of = lambda place: F.pmod(F.xxhash64(place, F.lit(seed + 1)), F.col("blocks"))
    # equal rows are one place; how many whole blocks, from the first, fit into what whole rounds leave of the target
    places = planned(small, F.col("source")).withColumn("block", block_of("place")).groupBy(sx, "block", "place").agg(F.sum("size").alias("z"), F.max("size").alias("one"), F.first("rest").alias("rest"))
    places = settled(places)
    blocks = places.groupBy(sx, "block").agg(F.sum("z").alias("words"), F.first("rest").alias("rest"))
    upto = blocks.selectExpr(sx, "block", "rest", f"sum(words) over (partition by {sx} order by block) as upto").where("upto <= rest")
    full = {r[sx]: r for r in upto.groupBy(sx).agg(F.max("block").alias("block"), F.max("upto").alias("upto")).collect()}
    for p in plan:
        p["next"], p["gap"] = (full[p[sx]].block + 1, p["rest"] - full[p[sx]].upto) if p[sx] in full else (0, p["rest"])
        p["fronts"], p["picks"] = [], []
    # the front of the next block, by place, as far as it fits; then on behind the row that did not, among those that still fit
    kind = "sx int, next bigint, gap double, fronts array<struct<gap:double,limit:bigint>>, picks array<bigint>"
    state = lambda: F.broadcast(inline_table(spark, json.dumps([{k: p[k] for k in ("sx", "next", "gap", "fronts", "picks")} for p in plan]), kind))
    in_front = lambda z, place: F.exists("fronts", lambda f: (z <= f["gap"]) & (place <= f["limit"]))
    for _ in range(walks):
        free = places.join(state(), sx).where((F.col("block") == F.col("next")) & (F.col("one") <= F.col("gap")) & ~in_front(F.col("one"), F.col("place")))
        walk = free.selectExpr(sx, "place", "gap", f"sum(z) over (partition by {sx} order by place) as upto").where("upto <= gap")
        got = walk.groupBy(sx).agg(F.max("place").alias("place"), F.max("upto").alias("upto")).collect()
        for r in got:
            plan[r[sx]]["fronts"].append({"gap": plan[r[sx]]["gap"], "limit": r.place})
            plan[r[sx]]["gap"] -= r.upto
        if not got:
            break
    # rows, one a source and round, that bring the sum nearer to the target
    for nearest in [False] * (fits - 1) + [True]:
        free = places.join(state(), sx).where("z > 0 and gap > 0 and block >= next and not array_contains(picks, place)").where((F.col("block") > F.col("next")) | ~in_front(F.col("one"), F.col("place")))
        off = F.abs(F.col("gap") - F.col("z"))
        # all but the last stay below the target, as a sum above it cannot be mended
        better = free.where((off < F.col("gap")) if nearest else F.col("z") <= F.col("gap"))
        for r in better.groupBy(sx).agg(F.min(F.struct(off.alias("off"), F.col("place"), F.col("z"))).alias("b")).select(sx, "b.*").collect():
            plan[r[sx]]["picks"].append(r.place)
            plan[r[sx]]["gap"] -= r.z
    # the tree deals each source's sequence of blocks, and only what it deals is drawn
    dealt = split_tree([p["whole"] * p["blocks"] + p["next"] for p in plan], shards, seed)
    ends = np.cumsum(dealt, axis=0)
    runs = [{"sx": k, "shard": int(x), "a": int(ends[x, k] - dealt[x, k]), "b": int(ends[x, k]) - 1, "blocks": plan[k]["blocks"]} for k in range(len(plan)) for x in np.flatnonzero(dealt[:, k])]
    slots = inline_table(spark, json.dumps(runs), "sx int, shard int, a bigint, b bigint, blocks bigint").select(sx, "blocks", "shard", F.explode(F.sequence("a", "b")).alias("slot"))
    by_block = slots.groupBy(F.col(sx).alias("bx"), F.pmod("slot", "blocks").alias("bn")).agg(F.transform(F.sort_array(F.collect_list(F.struct("slot", "shard"))), lambda x: x["shard"]).alias("dealt"))
    # rows meet the plan: two joins with broadcast tables, no shuffle. Columns of docs travel in one struct, whose name is none of theirs
    row, mine = fresh_name(docs, "row"), fresh_name(docs, "own")
    wide = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(row), own.alias(mine))
    out = planned(wide, F.col(f"{mine}.source"), ", next bigint, fronts array<struct<gap:double,limit:bigint>>, picks array<bigint>").withColumn("block", block_of(f"{mine}.place"))
    out = out.join(F.broadcast(by_block), (F.col(sx) == F.col("bx")) & (F.col("block") == F.col("bn")), "left")
    topped = ((F.col("block") == F.col("next")) & in_front(F.col(f"{mine}.size"), F.col(f"{mine}.place"))) | F.array_contains("picks", F.col(f"{mine}.place"))
    none = F.array().cast("array<int>")
    home = F.pmod(F.xxhash64(f"{mine}.place", F.lit(seed + 2)), F.lit(shards)).cast("int")
    where = F.when(F.col(f"{mine}.size") == 0, none).otherwise(F.concat(F.coalesce("dealt", none), F.when(topped, F.array(home)).otherwise(none)))
    mix = F.struct(F.col(f"{mine}.size").alias("size"), "source_size", "target", F.size(where).alias("copies"), where.alias("shards"), F.col(f"{mine}.place").alias("place"))
    return out.select(*[F.col(f"{row}.`{c}`") for c in docs.columns], mix.alias(name))


def shuffled(mix: DataFrame, deal: int = 16) -> DataFrame:
    """The rows of mixed() that are taken, as often as they are, without its struct: each copy goes to the shard that drew it, and rows are shuffled within a shard by hash.

    A shard's rows are dealt to `deal` tasks, so no shard is gathered in one; shards grow with the table. Empty tables, and mixes that take nothing, give no rows.
    """
    name, columns = mix.columns[-1], mix.columns[:-1]
    row = fresh_name(mix, "row")
    taken = mix.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias(row), F.col(f"`{name}`.place").alias("place"), F.posexplode(F.col(f"`{name}`.shards")).alias("copy", "part"))
    taken = taken.withColumn("order", F.xxhash64("place", "copy"))
    taken = taken.repartition("part", F.pmod("order", F.lit(deal))).sortWithinPartitions("part", "order")
    return taken.select(*[F.col(f"{row}.`{c}`") for c in columns])
