"""Mixing sources to target weights by a tree of budgets.

The budget in tokens goes down the tree root - domain - language - source in proportion to the weights of siblings.  A node
can take no more than its leaves of positive weight hold, times ``max_epochs``.  What a node cannot take goes to its siblings by
their weights; only when all of them are full is their parent short, and its own siblings get the rest.  Each leaf then takes whole
epochs of its documents and of one further epoch a prefix, in an order that is seeded by the epoch, up to its budget.

A token is a field between blanks; the end of a line parts no fields.  All sums are integers.  Shares are rounded down, and what
that leaves over goes, one token each, to the first children by name that are not full: no part of the budget is lost while
a leaf can take it.  The prefix of a leaf is found in steps, so that no task gathers a leaf: tokens are summed for 256 ranges of the
order, then for as many ranges within the one in which the budget ends, and only the last such range is looked at by document.

Defined results: null language, source or domain are the value ``none``; null and empty texts have 0 tokens; an unknown name
has weight 1; a node of weight 0 takes nothing and counts for nothing above it; repeated rows stand at the same place of the
order and are taken together or not at all.  An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import n_fields, saved

LEVELS = ("mix_domain", "mix_lang", "mix_source")
#: Production parameters.
DOMAIN_WEIGHTS = {"d0": 4, "d1": 3, "d2": 2, "d3": 1}
LANG_WEIGHTS = {"en": 6, "de": 3, "fr": 3, "es": 2}
SHARE, MAX_EPOCHS, SEED = (9, 10), 2, 17
#: Hexadecimal digits of a document's place in the order that a step looks at, and the steps before documents are looked at.
DIGITS, STEPS = 2, 2
BROADCAST_LEAVES = 100_000  # beyond so many leaves their budgets are joined by shuffle


def source_domain(source: Column) -> Column:
    """Domain of a source: the number in its name modulo 4; ``none`` without one."""
    number = F.regexp_extract(F.coalesce(source, F.lit("")), r"([0-9]{1,9})$", 1)
    return F.when(number == "", F.lit("none")).otherwise(F.concat(F.lit("d"), (number.cast("long") % 4).cast("string")))


def _weight(name: str, weights: dict[str, int]) -> Column:
    out = F.lit(1)
    for k, w in weights.items():
        out = F.when(F.col(name) == k, w).otherwise(out)
    return out.cast("long")


def _share_out(nodes: DataFrame, parent: list[str], name: str) -> DataFrame:
    """From columns budget (of the parent), cap and weight: how much each child takes, in place of ``budget``."""
    by = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    order = by.orderBy((F.col("cap") / F.col("weight")).asc(), F.col(name))
    upto = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    nodes = nodes.filter("weight > 0").withColumn("cap_before", F.sum("cap").over(upto) - F.col("cap")).withColumn("weight_from", F.sum("weight").over(by) - F.sum("weight").over(upto) + F.col("weight"))
    nodes = nodes.withColumn("full", F.expr("cap * weight_from <= (budget - cap_before) * weight"))
    nodes = nodes.withColumn("rest", F.col("budget") - F.sum(F.when(F.col("full"), F.col("cap")).otherwise(0)).over(by)).withColumn("rest_weight", F.sum(F.when(~F.col("full"), F.col("weight")).otherwise(0)).over(by))
    nodes = nodes.withColumn("share", F.expr("CASE WHEN full THEN cap ELSE (rest * weight) div rest_weight END"))
    open_, turn = (~F.col("full")).cast("long"), by.orderBy("full", name).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    nodes = nodes.withColumn("over", F.col("rest") - F.sum(F.col("share") * open_).over(by)).withColumn("turn", F.sum(open_).over(turn))
    share = F.col("share") + F.when(~F.col("full") & (F.col("turn") <= F.col("over")), 1).otherwise(0)
    return nodes.withColumn("budget", share.cast("long")).select(*parent, name, "budget")


def leaf_budgets(measured: DataFrame, weights: tuple[dict[str, int], ...], share: tuple[int, int], max_epochs: int, total: int | None = None) -> DataFrame:
    """Per leaf: tokens it holds, its budget, whole epochs and the tokens of the partial one."""
    leaves = measured.groupBy(*LEVELS).agg(F.sum("tokens").cast("long").alias("leaf_tokens"))
    takes = F.lit(True)
    for name, given in zip(LEVELS, weights, strict=True):
        takes = takes & (_weight(name, given) > 0)
    leaves = leaves.withColumn("cap", F.when(takes, F.col("leaf_tokens") * max_epochs).otherwise(0))
    budget = F.lit(total).cast("long") if total is not None else F.expr(f"leaf_sum * {share[0]} div {share[1]}")
    above = leaves.agg(F.coalesce(F.sum("leaf_tokens"), F.lit(0)).alias("leaf_sum")).select(budget.alias("budget"))
    nodes = None
    for depth, name in enumerate(LEVELS):
        parent = list(LEVELS[:depth])
        own = leaves.groupBy(*parent, name).agg(F.sum("cap").alias("cap")).withColumn("weight", _weight(name, weights[depth]))
        own = own.join(nodes, parent) if parent else own.crossJoin(F.broadcast(above))  # one row
        nodes = _share_out(own, parent, name)
    out = leaves.drop("cap").join(nodes, list(LEVELS), "left").withColumn("budget", F.coalesce("budget", F.lit(0).cast("long")))
    whole = F.expr("CASE WHEN leaf_tokens > 0 THEN budget div leaf_tokens ELSE 0L END")
    return out.withColumn("epochs", whole).withColumn("part", F.col("budget") - F.col("epochs") * F.col("leaf_tokens"))


def select(docs: DataFrame, domain: Column | None = None, weights: tuple[dict[str, int], ...] = (DOMAIN_WEIGHTS, LANG_WEIGHTS, {}), share: tuple[int, int] = SHARE, max_epochs: int = MAX_EPOCHS, seed: int = SEED, total: int | None = None) -> DataFrame:
    """Per row of ``docs``: doc_id, the leaf, tokens and ``copies``, how often the mix takes it."""
    names = [F.coalesce(c, F.lit("none")).alias(n) for n, c in zip(LEVELS, (source_domain(F.col("source")) if domain is None else domain, F.col("lang"), F.col("source")), strict=True)]
    measured = saved(docs.select("doc_id", *names, n_fields(F.col("text")).alias("tokens")), "mix")
    leaves = saved(leaf_budgets(measured, weights, share, max_epochs, total), "mixleaves")
    few = leaves.count() <= BROADCAST_LEAVES
    near = F.broadcast if few else (lambda x: x)
    order = F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("epochs").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    rows = measured.join(near(leaves), list(LEVELS)).withColumn("place", order).withColumn("before", F.lit(0).cast("long"))
    out, parts = ("doc_id", *LEVELS, "tokens"), []
    prefix = F.when(F.col("part") > 0, 1).otherwise(0)
    copies = lambda taken: (F.col("epochs") + taken).cast("long").alias("copies")
    for step in range(STEPS):
        # sums of the ranges of this step; per leaf the first range that does not fit whole, and what stands before it
        rows = rows.withColumn("range", F.substring("place", step * DIGITS + 1, DIGITS))
        upto = Window.partitionBy(*LEVELS).orderBy("range").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        sums = rows.groupBy(*LEVELS, "part", "before", "range").agg(F.sum("tokens").alias("n")).withColumn("end", F.sum("n").over(upto) + F.col("before"))
        cut = sums.filter("end > part").groupBy(*LEVELS).agg(F.min_by("range", "range").alias("cut"), F.min_by(F.col("end") - F.col("n"), "range").alias("upto"))
        rows = rows.join(near(saved(cut, "mixcut")), list(LEVELS), "left")
        taken = F.when(F.col("budget") == 0, F.lit(0)).when(F.col("cut").isNull() | (F.col("range") < F.col("cut")), prefix).otherwise(F.lit(0))
        parts.append(rows.filter("cut IS NULL OR range <> cut").select(*out, copies(taken)))
        rows = rows.filter("range = cut").withColumn("before", F.col("upto")).drop("cut", "upto", "range")
    upto = Window.partitionBy(*LEVELS).orderBy("place").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    last = rows.withColumn("end", F.sum("tokens").over(upto) + F.col("before"))
    done = last.select(*out, copies(F.when(F.col("end") <= F.col("part"), prefix).otherwise(0)))
    for part in parts:
        done = done.unionByName(part)
    return done


def mixed(docs: DataFrame, **how) -> DataFrame:
    """The documents of the mix, each as often as it was taken, with the columns of ``docs``."""
    chosen = select(docs, **how).groupBy(F.col("doc_id").alias("__id")).agg(F.max("copies").alias("__copies")).filter("__copies > 0")
    rows = docs.join(chosen, F.col("doc_id").eqNullSafe(F.col("__id")))
    return rows.withColumn("__copy", F.explode(F.expr("sequence(1L, __copies)"))).select(*[docs[c] for c in docs.columns])


def _sql_weight(name: str, weights: dict[str, int]) -> str:
    return "CASE " + " ".join(f"WHEN {name} = '{k}' THEN {w}" for k, w in weights.items()) + " ELSE 1 END" if weights else "1"


def _sql_level(parent: list[str], name: str, above: str, weights: dict[str, int]) -> str:
    """Each child against its siblings, two by two: a child is full if filling all siblings up to its own level costs no more than the budget."""
    keys = ", ".join([*parent, name])
    join = f"JOIN {above} p USING ({', '.join(parent)})" if parent else f"CROSS JOIN {above} p"
    same = " AND ".join(f"x.{k} = y.{k}" for k in parent) or "true"
    by = f"PARTITION BY {', '.join(parent)}" if parent else ""
    return f"""(WITH c AS (SELECT * FROM (SELECT {keys}, sum(cap)::HUGEINT AS cap, max({_sql_weight(name, weights)})::HUGEINT AS w FROM leaves GROUP BY {keys}) {join} WHERE w > 0),
      f AS (SELECT {", ".join(f"x.{k}" for k in [*parent, name])}, any_value(x.cap) AS cap, any_value(x.w) AS w, any_value(x.budget) AS budget,
              sum(least(y.cap * x.w, x.cap * y.w)) <= any_value(x.budget) * any_value(x.w) AS is_full FROM c x JOIN c y ON {same} GROUP BY ALL),
      g AS (SELECT *, budget - coalesce(sum(cap) FILTER (is_full) OVER ({by}), 0) AS rest, sum(w) FILTER (NOT is_full) OVER ({by}) AS rw FROM f),
      h AS (SELECT *, CASE WHEN is_full THEN cap ELSE rest * w // rw END AS share FROM g),
      i AS (SELECT *, rest - coalesce(sum(share) FILTER (NOT is_full) OVER ({by}), 0) AS spare, count(*) FILTER (NOT is_full) OVER ({by} ORDER BY {name}) AS turn FROM h)
      SELECT {keys}, (share + CASE WHEN NOT is_full AND turn <= spare THEN 1 ELSE 0 END)::BIGINT AS budget FROM i)"""


def oracle() -> str:
    """The production query: budgets by comparing siblings two by two, prefixes by plain windows over whole leaves."""
    a, b, c = LEVELS
    positive = " AND ".join(f"{_sql_weight(n, w)} > 0" for n, w in ((a, DOMAIN_WEIGHTS), (b, LANG_WEIGHTS), (c, {})))
    return f"""
    WITH m AS (SELECT doc_id, CASE WHEN regexp_extract(coalesce(source, ''), '([0-9]{{1,9}})$', 1) = '' THEN 'none'
                   ELSE 'd' || (regexp_extract(source, '([0-9]{{1,9}})$', 1)::BIGINT % 4) END AS {a}, coalesce(lang, 'none') AS {b}, coalesce(source, 'none') AS {c},
                 CASE WHEN coalesce(text, '') = '' THEN 0 ELSE length(text) - length(replace(text, ' ', '')) + 1 END::BIGINT AS tokens FROM documents),
    leaves AS (SELECT {a}, {b}, {c}, sum(tokens)::BIGINT AS leaf_tokens, (sum(CASE WHEN {positive} THEN tokens ELSE 0 END) * {MAX_EPOCHS})::BIGINT AS cap FROM m GROUP BY ALL),
    root AS (SELECT (sum(leaf_tokens) * {SHARE[0]} // {SHARE[1]})::BIGINT AS budget FROM leaves),
    l1 AS {_sql_level([], a, "root", DOMAIN_WEIGHTS)},
    l2 AS {_sql_level([a], b, "l1", LANG_WEIGHTS)},
    l3 AS {_sql_level([a, b], c, "l2", {})},
    k AS (SELECT leaves.*, coalesce(l3.budget, 0) AS budget FROM leaves LEFT JOIN l3 USING ({a}, {b}, {c})),
    e AS (SELECT *, CASE WHEN leaf_tokens > 0 THEN budget // leaf_tokens ELSE 0 END AS epochs FROM k),
    r AS (SELECT m.*, e.epochs, e.budget, e.budget - e.epochs * e.leaf_tokens AS part,
            sum(tokens) OVER (PARTITION BY {a}, {b}, {c} ORDER BY md5('{SEED}|' || epochs || '|' || coalesce(doc_id::VARCHAR, '')) RANGE UNBOUNDED PRECEDING) AS upto FROM m JOIN e USING ({a}, {b}, {c}))
    SELECT doc_id, {a}, {b}, {c}, tokens, (epochs + CASE WHEN part > 0 AND upto <= part THEN 1 ELSE 0 END)::BIGINT AS copies FROM r"""
