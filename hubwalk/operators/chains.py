"""The rest of a deep search: chains of vertices are passed in one step instead of one job for each level.

A vertex is passed through if whoever enters it can go on one way only: of all neighbours it has two, with edges there and back, or one before and another
after it.  Every other vertex is a stop, and so is every vertex a search stands at.  An edge learns the first edge of its chain and how many edges lie between by
doubling: it asks the edge it knows for the one that knows, so that a chain of L edges takes about log2(L) jobs.  Distances are then searched
over stops alone, chains being edges with a length, until no stop gets a smaller one.  A vertex's level is the smallest over the edges that enter
it, and the sources of those that give it are its neighbours on the level before; so the tree is that of the search level by level.

What this saves is jobs along paths.  Where a deep graph branches at every level (a ladder) there is a job for each still."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import drop_saved, saved, saved_counts, small


def passed(edges: DataFrame, stops: DataFrame) -> DataFrame:
    """(v, low, high): the vertices that are passed through, and those before them; of one neighbour before, both are it.  ``edges`` differ and have no loops."""
    side = lambda v, other, back: edges.select(F.col(v).alias("v"), F.col(other).alias("u"), F.lit(back).alias("back"), F.lit(False).alias("stop"))
    stop = stops.select("v", F.lit(None).cast("bigint").alias("u"), F.lit(False).alias("back"), F.lit(True).alias("stop"))
    of = lambda f, back: f(F.when(F.col("back") == F.lit(back), F.col("u")))
    each = side("tgt", "src", True).unionByName(side("src", "tgt", False)).unionByName(stop).groupBy("v")
    sums = each.agg(F.max("stop").alias("stop"), *[of(f, back).alias(f"{name}_{way}") for back, way in ((True, "in"), (False, "out")) for f, name in ((F.count, "n"), (F.min, "low"), (F.max, "high"))])
    both = "n_in = 2 AND n_out = 2 AND low_in = low_out AND high_in = high_out"
    on = "n_in = 1 AND n_out = 1 AND low_in <> low_out"
    return sums.filter(f"NOT stop AND (({both}) OR ({on}))").select("v", F.col("low_in").alias("low"), F.col("high_in").alias("high"))


def chained(edges: DataFrame, stops: DataFrame) -> DataFrame:
    """(src, tgt, a, length): for every edge the stop where its chain begins and the edges from there to ``tgt``; circles that no stop enters are left out."""
    edges, _ = saved(edges, "arcs")
    way, n = saved(passed(edges, stops), "passed")
    inner = F.col("low").isNotNull()
    before = F.when(F.col("low") == F.col("tgt"), F.col("high")).otherwise(F.col("low"))
    first = edges.join(small(way, n), F.col("src") == F.col("v"), "left").select(
        "src", "tgt", F.when(inner, before).otherwise(F.col("src")).alias("a"), F.when(inner, F.col("src")).otherwise(F.col("tgt")).alias("b"), F.when(inner, 2).otherwise(1).cast("bigint").alias("length"), inner.alias("open")
    )
    now, seen = saved_counts(first, "chains", open=F.count_if("open"))
    drop_saved(edges)
    drop_saved(way)
    left, more = None, seen["open"]
    while more and more != left:  # in every round a chain's next edges get to its stop; what never does is a circle
        known = now.select(F.col("src").alias("a"), F.col("tgt").alias("b"), F.col("a").alias("a2"), F.col("b").alias("b2"), F.col("length").alias("more"), F.col("open").alias("open2"))
        step = now.filter("open").join(known, ["a", "b"]).select("src", "tgt", F.col("a2").alias("a"), F.col("b2").alias("b"), (F.col("length") + F.col("more") - 1).alias("length"), F.col("open2").alias("open"))
        last, (now, seen) = now, saved_counts(now.filter("NOT open").unionByName(step), "chains", open=F.count_if("open"))
        drop_saved(last)
        left, more = more, seen["open"]
    return now.filter("NOT open").select("src", "tgt", "a", "length")


def rest(edges: DataFrame, front: DataFrame, levels: list[DataFrame], max_level: int | None = None) -> DataFrame:
    """(run, v, parent, level) of all that a search finds after ``levels``, the last of which is ``front``."""
    seen = levels[0].select("run", "v", "level")
    for x in levels[1:]:
        seen = seen.unionByName(x.select("run", "v", "level"))
    runs = levels[0].agg(F.count(F.lit(1)).alias("runs"))  # each begins with one root
    done = seen.groupBy("v").agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(runs), F.col("n") == F.col("runs")).select(F.col("v").alias("tgt"))
    edges = edges.filter("src <> tgt").distinct().join(done, "tgt", "left_anti").select("src", "tgt")
    chains = chained(edges, front.select("v").distinct())
    near = lambda d: d <= (max_level if max_level is not None else (1 << 62))
    stops = chains.select(F.col("a").alias("v")).distinct()
    links, _ = saved(chains.join(stops, F.col("tgt") == F.col("v"), "left_semi").groupBy("a", "tgt").agg(F.min("length").alias("length")), "links")
    state, n = saved(front.select("run", "v", F.col("level").cast("bigint").alias("d"), F.lit(True).alias("new")), "stops")
    new = n
    while new:
        met = links.join(small(state.filter("new").select("run", F.col("v").alias("a"), "d"), new), "a").select("run", F.col("tgt").alias("v"), (F.col("d") + F.col("length")).alias("way"))
        met = met.filter(near(F.col("way"))).groupBy("run", "v").agg(F.min("way").alias("way"))
        nearer = F.col("way").isNotNull() & (F.col("d").isNull() | (F.col("way") < F.col("d")))
        last, (state, got) = state, saved_counts(state.drop("new").join(met, ["run", "v"], "full").select("run", "v", F.least("d", "way").alias("d"), nearer.alias("new")), "stops", n=F.count(F.lit(1)), new=F.count_if("new"))
        drop_saved(last)
        n, new = got["n"], got["new"]
    met = chains.join(small(state.select("run", F.col("v").alias("a"), "d"), n), "a").select("run", F.col("tgt").alias("v"), (F.col("d") + F.col("length")).alias("level"), F.col("src").alias("parent"))
    best = met.filter(near(F.col("level"))).groupBy("run", "v").agg(F.min(F.struct("level", "parent")).alias("x"))
    fresh = best.join(seen.select("run", "v"), ["run", "v"], "left_anti")
    out, _ = saved(fresh.select("run", "v", F.col("x.parent").alias("parent"), F.col("x.level").cast("int").alias("level")), "level")
    for t in (chains, links, state):
        drop_saved(t)
    return out
