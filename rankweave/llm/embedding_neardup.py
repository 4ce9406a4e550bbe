"""Near-duplicate embeddings by sorted projection passes.

In every pass, vectors of a label are ordered by the concatenated signs of random projections, read as one key, so that close vectors
tend to stand close. The order is cut into tiles, and a vector is compared with those of its own tile and both
neighbours, by cosine in double precision: a product of two tiles at a time. The more vectors the largest label has, the more leading signs a pair has to
share to stand close, so the number of passes follows from that label's counted size.

Runs of equal keys over many tiles are vectors that no order parts. Around one vector of such a run, those within half the linking angle are all linked to each
other by the triangle inequality: they form a ball whose links are counted, not compared. The others of the run visit all its tiles, so everything in a run is met, for copies in
proportion to what no ball takes.

A pair counts in the first pass that brings it together, which both sides can tell from their tiles, so the passes' pairs are
united without ever being listed: groups give link counts and a spanning forest only. Equal vectors are one from the start.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import components, few, settled

#: Cosine from which vectors are linked; fewest passes, fewest signs in a key, vectors in a tile.
LEAST, PASSES, SIGNS, TILE = 0.93, 6, 24, 1024
#: Vectors whose products with a tile are held at a time, and visitors of a tile that one group takes.
STRIP, GUESTS = 256, 8192
#: Share of the links at LEAST that all passes together are expected to find.
RECALL = 0.95
SEED = 7


def plan(n: int, least: float = LEAST, tile: int = TILE) -> tuple[int, int]:
    """Passes and signs for n vectors in the largest label.

    Two vectors at an angle a differ in a sign with chance a / pi, and come to within 1.5 tiles once log2(n / 1.5 tiles) leading signs agree,
    if signs part the vectors evenly.
    """
    leading = max(0.0, math.log2(max(1, n) / (1.5 * tile)))
    met = (1 - math.acos(max(-1.0, min(1.0, least))) / math.pi) ** leading
    passes = PASSES if met >= 1 else max(PASSES, math.ceil(math.log(1 - RECALL) / math.log1p(-met)))
    return passes, max(SIGNS, math.ceil(leading) + 4)


def _usable(v: Column) -> Column:
    """Whether a vector can be compared: no null or non-finite component, not all zero."""
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.coalesce(~bad & F.exists(v, lambda x: x != 0), F.lit(False))


def keys(vectors: pa.Array, passes: int = PASSES, signs: int = SIGNS) -> np.ndarray:
    """(vectors, passes): signs of fixed random projections as numbers, most significant first."""
    out = np.zeros((len(vectors), passes), np.int64)
    rows = [np.array(v, np.float64) for v in vectors.to_pylist()]
    for width in {len(r) for r in rows}:
        at = [i for i, r in enumerate(rows) if len(r) == width]
        planes = np.random.default_rng(SEED).standard_normal((width, passes * signs))
        above = (np.stack([rows[i] for i in at]) @ planes > 0).reshape(len(at), passes, signs)
        out[at] = above @ (1 << np.arange(signs - 1, -1, -1))
    return out


def _keyed(passes: int, signs: int):
    def run(batches):
        for batch in batches:
            found = keys(batch.column(2), passes, signs)
            flat = pa.FixedSizeListArray.from_arrays(pa.array(found.ravel()), passes).cast(pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), flat], ["node", "label", "keys"])

    return run


def _tiles(distinct: DataFrame, passes: int, signs: int, tile: int) -> DataFrame:
    """(pass, label, key, node, tile, a, b): the tile in each pass, and where its run of equal keys is longer than two tiles, the run's first and last (else -1).

    Ranks come from one sort by range over all passes: place in the task plus what earlier tasks counted.
    """
    every = distinct.select("node", "label", "vector").mapInArrow(_keyed(passes, signs), "node long, label string, keys array<long>")
    every = every.select("node", "label", F.posexplode("keys").alias("pass", "key"))
    dealt = settled(every.repartitionByRange("pass", "label", "key", "node").withColumn("task", F.spark_partition_id()))
    local = F.row_number().over(Window.partitionBy("task", "pass", "label").orderBy("key", "node")) - 1
    before = dealt.groupBy("task", "pass", "label").agg(F.count("*").alias("n"))
    before = before.withColumn("before", F.sum("n").over(Window.partitionBy("pass", "label").orderBy("task")) - F.col("n")).drop("n")
    ranked = settled(dealt.withColumn("local", local).join(before, ["task", "pass", "label"]).select("pass", "label", "key", "node", ((F.col("local") + F.col("before")) / tile).cast("int").alias("tile")))
    runs = ranked.groupBy("pass", "label", "key").agg(F.min("tile").alias("a"), F.max("tile").alias("b"))
    wide = settled(runs.where(F.col("b") - F.col("a") > 1))  # shorter runs lie in neighbouring tiles anyway
    n = wide.count()
    if not n:
        return ranked.withColumns({"a": F.lit(-1), "b": F.lit(-1)})
    return settled(ranked.join(few(wide, n), ["pass", "label", "key"], "left").fillna(-1, ["a", "b"]))


def _visiting(ranked: DataFrame, balls: DataFrame) -> DataFrame:
    """The same rows with visits, whether the vector goes to all tiles of its run, and chunks, into how many groups the run's visitors are dealt.

    The ball with most members in a run stays where it is; everything else visits, so of any two of the run, unless both are of that ball, one goes to the other.
    """
    run = ["pass", "label", "key"]
    inside = settled(ranked.where("a >= 0").join(balls, "node", "left"))
    main = inside.where("ball IS NOT NULL").groupBy(*run, "ball").count().groupBy(*run).agg(F.max_by("ball", F.struct("count", "ball")).alias("main"))
    known = inside.select(*run, "node", "ball").join(main, run, "left").select(*run, "node", (~F.coalesce(F.col("ball") == F.col("main"), F.lit(False))).alias("visits"))
    counts = known.groupBy(*run).agg(F.greatest(F.lit(1), F.ceil(F.count_if("visits") / GUESTS)).cast("int").alias("chunks"))
    return ranked.join(known, [*run, "node"], "left").join(counts, run, "left").fillna({"visits": False, "chunks": 1})


def _cosine(u: Column, v: Column) -> Column:
    product = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, z: s + z)
    return product(u, v) / F.sqrt(product(u, u) * product(v, v))


def _balls(distinct: DataFrame, ranked: DataFrame, least: float) -> DataFrame:
    """(node, ball): vectors of a wide run of the first pass that lie within half the linking angle of the run's least node, which names the ball."""
    half = math.cos(math.acos(max(-1.0, min(1.0, least))) / 2) + 1e-9
    inside = ranked.where("pass = 0 AND a >= 0").join(distinct.select("node", "vector"), "node")
    heads = settled(inside.groupBy("label", "key").agg(F.min(F.struct("node", "vector")).alias("head")))
    near = inside.join(few(heads, heads.count() * 8), ["label", "key"]).where(F.size("vector") == F.size("head.vector")).where(_cosine(F.col("vector"), F.col("head.vector")) >= half)
    return settled(near.select("node", F.col("head.node").alias("ball")))


def _compare(least: float):
    def run(group: pa.Table) -> pa.Table:
        side = group.column("side").to_numpy()
        order = np.argsort(side, kind="stable")
        group = group.take(pa.array(order))
        side = side[order]
        split = int((side == 0).sum())
        n, at, low = group.num_rows, int(group.column("pass")[0].as_py()), int(group.column("low")[0].as_py())
        alone = low == int(group.column("high")[0].as_py())  # a tile with its visitors; else a tile and the next
        v = np.array(group.column("vector").combine_chunks().flatten().to_numpy(zero_copy_only=False), np.float64).reshape(n, -1)
        v /= np.linalg.norm(v, axis=1)[:, None]
        flat = group.column("passes").combine_chunks().flatten()
        of = {f: flat.field(f).to_numpy().reshape(n, -1) for f in ("tile", "a", "key")}
        visits = flat.field("visits").to_numpy(zero_copy_only=False).reshape(n, -1)
        ids, copies, ball = (group.column(c).to_numpy() for c in ("node", "copies", "ball"))
        chunk = int(group.column("chunk")[0].as_py())
        links, parent = np.zeros(n, np.int64), {}

        def root(x: int) -> int:
            while (up := parent.get(x, x)) != x:
                parent[x] = parent.get(up, up)
                x = up
            return x

        for start in range(0, split, STRIP):
            rows = slice(start, min(start + STRIP, split))
            first = rows.start if alone else split
            i, j = np.nonzero(v[rows] @ v[first:].T >= least)
            i, j = i + rows.start, j + first
            own = (side[j] == 0) & (i < j) & (chunk == 0) if alone else np.ones(len(i), bool)
            if alone:  # a visitor meets the tile's vectors of its own run, and of those that visit as well only the ones after it
                guest = (side[j] == 1) & (of["key"][i, at] == of["key"][j, at]) & (~visits[i, at] | (ids[i] > ids[j]))
                own |= guest
            own &= (ball[i] < 0) | (ball[i] != ball[j])
            i, j = i[own], j[own]
            for q in range(at):
                met = np.abs(of["tile"][i, q] - of["tile"][j, q]) <= 1
                met |= (of["a"][i, q] >= 0) & (of["key"][i, q] == of["key"][j, q])
                i, j = i[~met], j[~met]
            np.add.at(links, i, copies[j])
            np.add.at(links, j, copies[i])
            for x, y in zip(ids[i].tolist(), ids[j].tolist(), strict=True):
                x, y = root(x), root(y)
                if x != y:
                    parent[max(x, y)] = min(x, y)
        some = np.flatnonzero(links)
        return pa.table({"node": pa.array(ids[some], pa.int64()), "links": pa.array(links[some], pa.int64()), "root": pa.array([root(x) for x in ids[some].tolist()], pa.int64())})

    return run


def near_duplicates(embeddings: DataFrame, least: float = LEAST, passes: int | None = None, signs: int | None = None, tile: int = TILE) -> DataFrame:
    """(vec_id, n_links, component_id) for every row of (vec_id, embedding, label).

    Rows with a null label, a null or empty vector, a null or non-finite component or zero norm link with nothing; vectors of different length neither.
    Equal vectors of a label link with each other. Other columns are ignored. Passes and signs follow from the largest label unless given.
    """
    prints = [F.xxhash64("embedding"), F.xxhash64(F.reverse("embedding"), F.lit(1))]
    rows = embeddings.select("vec_id", F.when(F.col("label").isNotNull() & _usable(F.col("embedding")), F.struct(F.col("label").cast("string").alias("label"), prints[0].alias("h1"), prints[1].alias("h2"))).alias("k"), "embedding")
    good = rows.where("k IS NOT NULL")
    distinct = settled(good.groupBy("k.label", "k.h1", "k.h2").agg(F.min("vec_id").alias("id"), F.count("*").alias("copies"), F.first("embedding").alias("vector")).withColumn("node", F.monotonically_increasing_id()))
    largest = distinct.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    planned = plan(largest, least, tile)
    passes, signs = passes or planned[0], signs or planned[1]
    ranked = _tiles(distinct, passes, signs, tile)
    crowded = not ranked.where("a >= 0").isEmpty()
    balls = _balls(distinct, ranked, least) if crowded else None
    ranked = _visiting(ranked, balls) if crowded else ranked.withColumns({"visits": F.lit(False), "chunks": F.lit(1)})
    placed = distinct.join(ranked.groupBy("node").agg(F.array_sort(F.collect_list(F.struct("pass", "tile", "a", "b", "key", "visits", "chunks"))).alias("passes")).hint("merge"), "node")
    placed = placed.join(balls, "node", "left") if crowded else placed.withColumn("ball", F.lit(None).cast("long"))
    placed = placed.select("node", "copies", "label", "vector", F.size("vector").alias("width"), "passes", F.coalesce("ball", F.lit(-1).cast("long")).alias("ball"))
    per = placed.withColumn("p", F.explode("passes"))
    own, chunks = F.col("p.tile"), F.col("p.chunks")
    spot = lambda low, high, side, chunk: F.struct(low.cast("int").alias("low"), high.cast("int").alias("high"), F.lit(side).alias("side"), chunk.cast("int").alias("chunk"))
    first = F.lit(0)
    here = F.transform(F.sequence(first, chunks - 1), lambda c: spot(own, own, 0, c))
    far = F.filter(F.sequence(F.greatest("p.a", first), F.greatest("p.b", first)), lambda t: F.col("p.visits") & (F.abs(t - own) > 1))
    visits = F.transform(far, lambda t: spot(t, t, 1, F.pmod(F.xxhash64("node"), chunks)))
    seats = per.select("node", "copies", "label", "width", "vector", "passes", "ball", F.col("p.pass").alias("pass"), F.explode(F.concat(here, F.array(spot(own, own + 1, 0, first), spot(own - 1, own, 1, first)), visits)).alias("s")).where("s.low >= 0")
    seats = seats.select("node", "copies", "label", "width", "vector", "passes", "ball", "pass", "s.low", "s.high", "s.side", "s.chunk")
    found = settled(seats.groupBy("label", "width", "pass", "low", "high", "chunk").applyInArrow(_compare(least), "node long, links long, root long"))
    if crowded:  # a ball's members are linked to each other
        size = placed.where("ball >= 0").groupBy("ball").agg(F.sum("copies").alias("size"))
        found = found.unionByName(placed.where("ball >= 0").join(size, "ball").select("node", (F.col("size") - F.col("copies")).alias("links"), F.col("ball").alias("root")))
    linked = found.groupBy("node").agg(F.sum("links").alias("links"))
    reached = components(found.where("node <> root").select(F.col("node").alias("a"), F.col("root").alias("b"))).withColumnRenamed("component", "head")
    known = settled(distinct.join(linked, "node", "left").join(reached, "node", "left").select("label", "h1", "h2", "id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("head", "node").alias("head")))
    heads = settled(known.groupBy("head").agg(F.min("id").alias("component_id")))
    known = settled(known.join(heads, "head").select("label", "h1", "h2", "n_links", "component_id"))
    lost = rows.where("k IS NULL").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return good.select("vec_id", "k.*").join(known, ["label", "h1", "h2"]).select("vec_id", "n_links", "component_id").unionByName(lost)
