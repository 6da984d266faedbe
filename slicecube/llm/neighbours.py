"""Approximate nearest neighbours by NN-descent.

Equal vectors are one node of the graph. The first lists come from buckets of random half-spaces. A round of NN-descent
joins every node's neighbours, in both directions, with their vectors, compares them with each other within the node,
and keeps the nearest of what each has met. Vectors travel as 16-bit numbers during these
rounds; all that is reported is computed in double precision on the original ones. A query walks the graph greedily: the nearest nodes not yet expanded
bring their neighbours, round after round.

Defined results: rows with a null id or a null, zero or non-finite vector take no part; shorter vectors have zeros after
their last component; every row is a candidate and, by its id, a query of its own, also where ids or whole rows repeat;
equal vectors are found through their node, smaller ids first; with fewer candidates than asked for all are returned; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, small, table

EVERY, TOP = 50, 5
NEIGHBOURS, REVERSE, ROUNDS, TREES, BUCKET, MEET = 32, 32, 12, 8, 96, 12
#: Rounds end when no more than this share of the links is new.
SETTLED = 0.02
EXPAND, WALKS, BEAM, SHORTLIST = 64, 4, 500, 100


def usable(rows: DataFrame) -> DataFrame:
    """vec_id, v array<double>, m of the rows that take part: each different row once, and how often it is there."""
    v = F.transform("embedding", lambda x: x.cast("double"))
    ok = "vec_id is not null and v is not null and size(v) > 0 and forall(v, x -> x is not null and not isnan(x) and abs(x) < double('Infinity')) and exists(v, x -> x != 0)"
    rows = rows.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).where(ok)
    width = F.lit(rows.agg(F.max(F.size("v"))).first()[0] or 0)
    rows = rows.select("vec_id", F.when(F.size("v") < width, F.concat("v", F.array_repeat(F.lit(0.0), width - F.size("v")))).otherwise(F.col("v")).alias("v"))
    return rows.groupBy("vec_id", "v").agg(F.count(F.lit(1)).alias("m"))


def _unit(v: pd.Series) -> np.ndarray:
    x = np.stack(v.to_numpy()).astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)  # no overflow in the squares
    return x / np.sqrt(np.square(x).sum(axis=1, keepdims=True))


def nodes(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Nodes (node, v, small: the unit vector as bytes) and members (node, vec_id, m): the TOP + 1 smallest ids of each node."""
    keyed = rows.select("vec_id", "v", "m", F.xxhash64("v").alias("a"), F.xxhash64(F.lit("b"), "v").alias("b"))
    keyed = cut(keyed, "keyed-vectors")
    # a node's number is a hash of its vector, since ids may repeat; (a, b) tells vectors apart
    first = keyed.groupBy("a", "b").agg(F.first("v").alias("v")).select("a", "b", F.col("a").alias("node"), "v")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            if len(pdf):
                unit = _unit(pdf["v"])
                small = np.rint(unit * (32767 / np.abs(unit).max(axis=1, keepdims=True))).astype(np.int16)
                yield pdf.assign(small=[r.tobytes() for r in small])

    graph = cut(first.mapInPandas(run, "a long, b long, node long, v array<double>, small binary"), "nodes")
    ranked = keyed.select("vec_id", "m", "a", "b").withColumn("r", F.row_number().over(Window.partitionBy("a", "b").orderBy("vec_id")))
    least = ranked.where(F.col("r") <= TOP + 1).select("vec_id", "m", "a", "b")
    return graph, cut(least.join(graph.select("a", "b", "node"), ["a", "b"]).select("node", "vec_id", "m"), "members")


def whole_runs(batches: Iterator[pd.DataFrame], key: str) -> Iterator[pd.DataFrame]:
    """Frames that hold every row of their keys; the input is sorted by key."""
    held: list[pd.DataFrame] = []
    for pdf in batches:
        if not len(pdf):
            continue
        held.append(pdf)
        keys = pdf[key].to_numpy()
        if keys[0] == keys[-1]:
            continue
        whole = pd.concat(held, ignore_index=True)
        done = int(np.argmax(whole[key].to_numpy() == keys[-1]))
        held = [whole.iloc[done:]]
        if done:
            yield whole.iloc[:done]
    if held:
        yield pd.concat(held, ignore_index=True)


def _bounds(keys: np.ndarray) -> list[int]:
    return [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]


#: age: 1 for links that the last round brought.
LINKS = "u long, v long, s float, age int"


def _meet(keep: int):
    """Rows (at, node, small, age, worst) sorted by at: of the pairs of nodes that meet at one place, one of them new
    there, the keep nearest of each node that beat the worst in its list."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in whole_runs(batches, "at"):
            ids, age, worst = (pdf[c].to_numpy() for c in ("node", "age", "worst"))
            x = np.frombuffer(b"".join(pdf["small"]), np.int16).reshape(len(ids), -1).astype(np.float32)
            x /= np.maximum(1e-9, np.sqrt(np.square(x).sum(axis=1, keepdims=True)))
            us, vs, ss = [], [], []
            bounds = _bounds(pdf["at"].to_numpy())
            for a, b in zip(bounds, bounds[1:], strict=False):
                n = b - a
                if n < 2 or not age[a:b].any():
                    continue
                sims = x[a:b] @ x[a:b].T
                sims[(age[a:b, None] + age[None, a:b]) == 0] = -2
                sims[ids[a:b, None] == ids[None, a:b]] = -2
                near = np.argpartition(-sims, keep - 1, axis=1)[:, :keep] if keep < n else np.broadcast_to(np.arange(n), (n, n))
                best = np.take_along_axis(sims, near, axis=1)
                i, j = np.nonzero(best > np.maximum(worst[a:b], -1.5)[:, None])
                us.append(ids[a:b][i])
                vs.append(ids[a:b][near[i, j]])
                ss.append(best[i, j])
            if us:
                yield pd.DataFrame({"u": np.concatenate(us), "v": np.concatenate(vs), "s": np.concatenate(ss), "age": np.int32(1)})

    return run


def _nearest(keep: int):
    """Rows (u, v, s, age) sorted by u: the keep nearest different ones of each; a link that was there is old."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in whole_runs(batches, "u"):
            u, v, s, age = (pdf[c].to_numpy() for c in ("u", "v", "s", "age"))
            order = np.lexsort((age, v, u))
            u, v, s, age = u[order], v[order], s[order], age[order]
            new = np.concatenate(([True], (u[1:] != u[:-1]) | (v[1:] != v[:-1])))
            u, v, s, age = u[new], v[new], s[new], age[new]
            order = np.lexsort((v, -s, u))
            u, v, s, age = u[order], v[order], s[order], age[order]
            bounds = _bounds(u)
            ok = np.arange(len(u)) - np.repeat(bounds[:-1], np.diff(bounds)) < keep
            yield pd.DataFrame({"u": u[ok], "v": v[ok], "s": s[ok], "age": age[ok]})

    return run


def _sorted(df: DataFrame, key: str) -> DataFrame:
    return df.repartition(key).sortWithinPartitions(key)


def first_links(graph: DataFrame, n: int, keep: int, trees: int, bucket: int) -> DataFrame:
    """Neighbours within buckets of random half-spaces; a bucket of more than `bucket` nodes is dealt out by hash."""
    bits = max(0, math.ceil(math.log2(max(1, n / bucket))))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            if not len(pdf):
                continue
            x = np.frombuffer(b"".join(pdf["small"]), np.int16).reshape(len(pdf), -1).astype(np.float32)
            for t in range(trees):
                planes = np.random.default_rng(t).normal(size=(x.shape[1], max(1, bits))).astype(np.float32)
                code = ((x @ planes) > 0) @ (1 << np.arange(planes.shape[1], dtype=np.int64)) if bits else np.zeros(len(x), dtype=np.int64)
                yield pd.DataFrame({"code": code * trees + t, "node": pdf["node"], "small": pdf["small"]})

    coded = graph.select("node", "small").mapInPandas(run, "code long, node long, small binary")
    sizes = coded.groupBy("code").agg(F.ceil(F.count(F.lit(1)) / (2 * bucket)).cast("int").alias("parts"))
    dealt = coded.join(sizes, "code").select(F.xxhash64("code", F.pmod(F.xxhash64("code", "node"), "parts")).alias("at"), "node", "small", F.lit(1).alias("age"), F.lit(-2.0).cast("float").alias("worst"))
    return _sorted(dealt, "at").mapInPandas(_meet(keep), LINKS)


def both_ways(links: DataFrame, reverse: int) -> DataFrame:
    """(u, v, age): links and, of the links that point at a node, `reverse` drawn by hash, new ones first."""
    back = links.select(F.col("v").alias("u"), F.col("u").alias("v"), "age")
    drawn = back.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy(F.desc("age"), F.xxhash64("u", "v")))).where(F.col("r") <= reverse)
    return links.select("u", "v", "age").union(drawn.select("u", "v", "age")).groupBy("u", "v").agg(F.max("age").alias("age"))


def descend(graph: DataFrame, keep: int = NEIGHBOURS, rounds: int = ROUNDS, trees: int = TREES, bucket: int = BUCKET) -> DataFrame:
    """Links (u, v, s) of the neighbour graph over all nodes."""
    n = graph.count()
    links = cut(_sorted(first_links(graph, n, keep, trees, bucket), "u").mapInPandas(_nearest(keep), LINKS), "links")
    for _ in range(rounds):
        # a node with its list; a list that isn't full can't be beaten by nothing
        lists = links.groupBy("u").agg(F.collect_list(F.struct("v", "age")).alias("list"), F.min("s").alias("least"))
        worst = F.when(F.size("list") >= keep, F.col("least")).otherwise(F.lit(-2.0)).cast("float")
        here = graph.select("node", "small").join(lists, F.col("node") == F.col("u"), "left").select("node", "small", "list", F.coalesce(worst, F.lit(-2.0).cast("float")).alias("worst"))
        here = cut(here, "lists")
        # every node goes to the places of its list, and, drawn by hash with new links first, calls those of it to its own
        sent = here.select("node", "small", "worst", F.explode("list").alias("x")).select(F.col("x.v").alias("at"), "node", "small", F.col("x.age").alias("age"), "worst")
        sent = sent.withColumn("r", F.row_number().over(Window.partitionBy("at").orderBy(F.desc("age"), F.xxhash64("at", "node")))).where(F.col("r") <= REVERSE).drop("r")
        called = links.join(here.select("node", "small", "worst"), links.v == F.col("node")).select(F.col("u").alias("at"), "node", "small", "age", "worst")
        own = here.select(F.col("node").alias("at"), "node", "small", F.lit(0).alias("age"), "worst")
        found = _sorted(sent.union(called).union(own), "at").mapInPandas(_meet(MEET), LINKS)
        links = cut(_sorted(links.withColumn("age", F.lit(0)).union(found), "u").mapInPandas(_nearest(keep), LINKS), "links")
        if links.where("age = 1").count() <= SETTLED * n * min(keep, n):
            break
    return links


def _score(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        if len(pdf):
            yield pd.DataFrame({"q": pdf["q"], "node": pdf["node"], "s": (_unit(pdf["qv"]) * _unit(pdf["v"])).sum(axis=1).clip(-1, 1)})


def _near(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        if len(pdf):
            x, y = (np.frombuffer(b"".join(pdf[c]), np.int16).reshape(len(pdf), -1).astype(np.float32) for c in ("qs", "small"))
            size = np.sqrt(np.square(x).sum(axis=1) * np.square(y).sum(axis=1))
            yield pd.DataFrame({"q": pdf["q"], "node": pdf["node"], "s": (x * y).sum(axis=1) / np.maximum(size, 1e-9)})


def _beam(keep: int, expand: int):
    """Rows (q, node, s, gone) sorted by q: the keep nearest of each query; gone is 1 for those that go on now, 2 for
    those that went before."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in whole_runs(batches, "q"):
            q, node, s, gone = (pdf[c].to_numpy() for c in ("q", "node", "s", "gone"))
            order = np.lexsort((-gone, node, q))
            order = order[np.concatenate(([True], (q[order][1:] != q[order][:-1]) | (node[order][1:] != node[order][:-1])))]
            order = order[np.lexsort((node[order], -s[order], q[order]))]
            q, node, s, gone = q[order], node[order], s[order], np.where(gone[order] > 0, 2, 0)
            bounds = _bounds(q)
            first = np.repeat(bounds[:-1], np.diff(bounds))
            fresh = np.cumsum(gone == 0)
            ahead = fresh - (fresh[first] - (gone[first] == 0))  # how many not yet gone are as near
            gone = np.where((gone == 0) & (ahead <= expand), 1, gone).astype(np.int32)
            ok = np.arange(len(q)) - first < keep
            yield pd.DataFrame({"q": q[ok], "node": node[ok], "s": s[ok], "gone": gone[ok]})

    return run


def walk(queries: DataFrame, graph: DataFrame, links: DataFrame, walks: int = WALKS, expand: int = EXPAND, beam: int = BEAM) -> DataFrame:
    """(q, node, s): the nearest that the greedy walks of the queries (q, qv) have met, s the cosine in double precision."""
    steps = cut(both_ways(links, 2 * REVERSE).select(F.col("u").alias("at"), F.col("v").alias("next")), "steps")
    asking = small(cut(queries.select("q").join(graph.select(F.col("node").alias("q"), F.col("small").alias("qs")), "q"), "asking"))
    bytes_, vectors = graph.select(F.col("node").alias("n"), "small"), graph.select(F.col("node").alias("n"), "v")

    def near(pairs: DataFrame) -> DataFrame:
        full = pairs.join(bytes_, F.col("node") == F.col("n")).join(asking, "q").select("q", "node", "qs", "small")
        return full.mapInPandas(_near, "q long, node long, s float")

    schema = "q long, node long, s float, gone int"
    # a query is a node itself: its walk starts there
    state = queries.select("q", F.col("q").alias("node"), F.lit(2.0).cast("float").alias("s"), F.lit(1).alias("gone"))
    for _ in range(walks):
        front = small(state.where("gone = 1").select("q", F.col("node").alias("at")))
        new = near(front.join(steps, "at").select("q", F.col("next").alias("node")).distinct()).withColumn("gone", F.lit(0))
        state = cut(_sorted(state.union(new), "q").mapInPandas(_beam(beam, expand), schema), "walk")
    best = state.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("s"), "node"))).where(F.col("r") <= SHORTLIST).select("q", "node")
    full = best.join(queries, "q").join(vectors, F.col("node") == F.col("n")).select("q", "node", "qv", "v")
    return full.mapInPandas(_score, "q long, node long, s double")


def search(rows: DataFrame, every: int = EVERY, top: int = TOP) -> DataFrame:
    """query_id, rank, vec_id, score for the rows (vec_id, embedding) whose id `every` divides."""
    usables = cut(usable(rows), "vectors")
    graph, members = nodes(usables)
    links = descend(graph)
    asking = usables.where(F.col("vec_id") % every == 0).select("vec_id", F.col("m").alias("times"), F.xxhash64("v").alias("a"), F.xxhash64(F.lit("b"), "v").alias("b"))
    asking = cut(asking.join(graph.select("a", "b", "node", "v"), ["a", "b"]).select(F.col("vec_id").alias("query_id"), "times", F.col("node").alias("q"), F.col("v").alias("qv")), "queries")
    met = walk(asking.select("q", "qv").dropDuplicates(["q"]), graph, links)
    # a node's TOP + 1 smallest ids and the TOP nearest ids of other nodes hold every answer of its queries
    order = Window.partitionBy("q").orderBy(F.desc("s"), "vec_id")
    pairs = met.join(members, "node").withColumn("own", F.col("q") == F.col("node"))
    others = pairs.where("not own").withColumn("r", F.row_number().over(order)).where(F.col("r") <= top).drop("r")
    best = pairs.where("own").unionByName(others).select("q", "vec_id", "s", "m", "own")
    # a row is no candidate of its own; a row that is there m times has m - 1 others like it
    copies = F.col("m") - (F.col("own") & (F.col("vec_id") == F.col("query_id"))).cast("long")
    found = asking.select("query_id", "times", "q").join(best, "q").withColumn("copies", F.least(copies, F.lit(top)))
    found = found.where("copies > 0").select("query_id", "times", "q", "vec_id", "s", F.explode(F.sequence(F.lit(1).cast("long"), "copies")).alias("copy"))
    ranked = found.withColumn("rank", F.row_number().over(Window.partitionBy("query_id", "q").orderBy(F.desc("s"), "vec_id"))).where(F.col("rank") <= top)
    return ranked.withColumn("row", F.explode(F.sequence(F.lit(1).cast("long"), "times"))).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", F.col("s").alias("score"))


def op4_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"))
