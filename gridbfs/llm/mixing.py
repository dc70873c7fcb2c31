"""Mixing sources to target weights by hierarchical budgeting.

The tree is domain, language, source.  A token budget runs down it by the
weights of siblings.  What a node can use is known bottom-up: its leaves' tokens
times the allowed epochs, leaves and branches of weight zero left out.  A node
that cannot use its share passes the shortage to its siblings first; since a
parent never gets more than its children can use, only what all siblings
together cannot use is left to the parent's level.  A leaf then takes whole
epochs and a prefix of its documents in the seeded order of the next epoch.

Weights are proportions among siblings.  Siblings that the mix does not name
share what the named ones leave of 1, by tokens ** temperature; where none is
named that is the whole.

Splitting a budget is a rising water level for each parent: a child takes the
level times its weight, at most its limit.  Each round is one aggregation over
the children, so a tree may have any number of leaves.

The order key of an epoch is a seeded hash.  A leaf's rows fall into ranges of
that key, as many as keep a range small whatever the leaf's share of the rows,
and the prefix is found from range totals, so no window covers a whole leaf.

Defined cases: null language or source is a leaf named by the empty string; a
null text is an empty text of no tokens, which is taken with its range; a leaf
without a budget gives nothing; rows that repeat are documents of their own and
share out the copies that they get; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.llm.common import WORD, join_by_keys
from gridbfs.sources.scratch import materialize, release

RANGE_ROWS = 20_000
PATH = ("root", "domain", "lang", "source")


@dataclass(frozen=True)
class Mix:
    """Weights by path: (domain,), (domain, language) or (domain, language, source)."""

    weights: Mapping[tuple, float] = field(default_factory=dict)
    temperature: float = 0.7  # of tokens, for siblings without a weight
    share: float = 0.9  # budget as a part of the tokens at hand
    max_epochs: int = 2
    seed: int = 42


def numbered_domain(lang: Column, source: Column) -> Column:
    """The domain of a source by its trailing number, in fives: web, books, forums, reference; others without a number."""
    number = F.regexp_extract(source, "([0-9]{1,9})$", 1).try_cast("int")
    named = F.element_at(F.array(*[F.lit(x) for x in ("web", "books", "forums", "reference")]), F.pmod(F.floor(number / 5), F.lit(4)).cast("int") + 1)
    return F.coalesce(named, F.lit("others"))


# The registered mix: targets for domains, and for languages alike in each.
TARGETS = Mix(
    weights={
        ("web",): 0.40, ("books",): 0.25, ("forums",): 0.15, ("reference",): 0.20,
        **{(d, lang): w for d in ("web", "books", "forums", "reference") for lang, w in (("en", 0.6), ("fr", 0.15), ("de", 0.15), ("es", 0.1))},
    }
)


def _weighted(nodes: DataFrame, depth: int, mix: Mix) -> DataFrame:
    """``nodes`` (path up to ``depth``, tokens, limit) with w, and limit 0 where w is 0."""
    path = list(PATH[: depth + 1])
    named = [(*p, float(w)) for p, w in mix.weights.items() if len(p) == depth]
    schema = ", ".join(f"{c} string" for c in path[1:]) + ", named double"
    table = nodes.join(F.broadcast(nodes.sparkSession.createDataFrame(named, schema)), path[1:], "left")
    table = table.withColumn("own", F.when(F.col("named").isNull(), F.pow(F.col("tokens").cast("double"), F.lit(mix.temperature))).otherwise(0.0))
    sums = table.groupBy(*path[:-1]).agg(F.coalesce(F.sum("named"), F.lit(0.0)).alias("taken"), F.sum("own").alias("owns"))
    left = F.greatest(F.lit(0.0), 1 - F.col("taken"))
    w = F.coalesce(F.col("named"), F.when(F.col("owns") > 0, left * F.col("own") / F.col("owns")), F.lit(0.0))
    out = table.join(sums, path[:-1]).withColumn("w", w)
    return out.withColumn("limit", F.when(F.col("w") > 0, F.col("limit")).otherwise(0)).drop("named", "own", "taken", "owns")


def _fill(children: DataFrame, parents: DataFrame, depth: int) -> DataFrame:
    """``children`` with their part of the budget of ``parents`` (path, budget)."""
    path = list(PATH[:depth])
    water, old = materialize(parents.select(*path, "budget", F.lit(0.0).alias("level")), "water"), None
    while True:
        full = F.col("limit") <= F.col("level") * F.col("w")
        sums = children.join(water, path).groupBy(*path, "budget", "level").agg(
            F.sum(F.when(full, F.col("limit")).otherwise(0)).alias("spent"), F.sum(F.when(full, 0.0).otherwise(F.col("w"))).alias("thirst")
        )
        rise = F.when(F.col("thirst") > 0, (F.col("budget") - F.col("spent")) / F.col("thirst")).otherwise(F.lit(float("inf")))
        nxt = materialize(sums.select(*path, "budget", rise.alias("level"), (rise > F.col("level") * (1 + 1e-12)).alias("moved")), "water")
        if old is not None:
            release(old)
        old, water = water, nxt.drop("moved")
        if nxt.filter("moved").isEmpty():
            break
    part = F.when(F.col("limit") <= F.col("level") * F.col("w"), F.col("limit").cast("double")).otherwise(F.col("level") * F.col("w"))
    return children.join(water.drop("budget"), path).withColumn("budget", part).drop("level")


def budgets(leaves: DataFrame, mix: Mix, budget: float | None = None) -> DataFrame:
    """(domain, lang, source, tokens, n, budget): whole tokens for each leaf (domain, lang, source, tokens, n)."""
    levels = {3: leaves.withColumns({"root": F.lit(0), "limit": F.col("tokens") * mix.max_epochs})}
    for depth in (3, 2, 1):
        levels[depth] = materialize(_weighted(levels[depth], depth, mix), "mix-level")
        levels[depth - 1] = levels[depth].groupBy(*PATH[:depth]).agg(F.sum("tokens").alias("tokens"), F.sum("limit").alias("limit"))
    wanted = F.lit(float(budget)) if budget is not None else F.col("tokens") * mix.share
    parents = levels[0].select("root", F.least(wanted, F.col("limit").cast("double")).alias("budget"))
    for depth in (1, 2, 3):
        parents = _fill(levels[depth], parents, depth)
    return parents.select(*PATH[1:], "tokens", "n", F.floor(F.col("budget") + 1e-6).cast("long").alias("budget"))


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def mix_sources(
    docs: DataFrame,
    mix: Mix = TARGETS,
    domain: Callable[[Column, Column], Column] = numbered_domain,
    tokens: Callable[[Column], Column] = word_count,
    id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source",
) -> DataFrame:
    """(doc_id, row_key, domain, lang, source, tokens, times): how often each document is taken (0 to max_epochs).

    ``row_key`` tells apart rows that share an id but not a text.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    lang, source = F.coalesce(F.col(lang_col), F.lit("")), F.coalesce(F.col(source_col), F.lit(""))
    keyed = docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("row_key"), domain(lang, source).alias("domain"),
        lang.alias("lang"), source.alias("source"), tokens(text).alias("tokens"),
    )
    keyed = materialize(keyed, "mix-keys")
    leaf = list(PATH[1:])
    sizes = materialize(keyed.groupBy(*leaf).agg(F.sum("tokens").alias("tokens"), F.count("*").alias("n")), "mix-leaves")
    plan = budgets(sizes, mix).withColumnRenamed("tokens", "leaf_tokens")
    epochs = F.when(F.col("leaf_tokens") > 0, F.expr("budget div leaf_tokens")).otherwise(0).cast("int")
    plan = materialize(plan.withColumn("epochs", epochs).withColumn("rest", F.col("budget") - F.col("epochs") * F.col("leaf_tokens")), "mix-plan")
    bits = max(4, ((sizes.agg(F.max("n")).first()[0] or 1) // RANGE_ROWS).bit_length() + 1)

    # the order key of the epoch that is not whole, with its leading bits as a range number
    rows = join_by_keys(keyed, plan, leaf).withColumn("h", F.xxhash64(F.lit(mix.seed), "epochs", "doc_id", "row_key"))
    ranged = rows.withColumn("range", F.shiftrightunsigned("h", 64 - bits)).drop("budget", "leaf_tokens", "n")
    totals = ranged.groupBy(*leaf, "range").agg(F.sum("tokens").alias("rt"))
    before = Window.partitionBy(*leaf).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    prefix = totals.select(*leaf, "range", F.coalesce(F.sum("rt").over(before), F.lit(0)).alias("ahead"))
    inside = Window.partitionBy(*leaf, "range").orderBy("h", "doc_id").rowsBetween(Window.unboundedPreceding, 0)
    placed = ranged.withColumn("upto", F.sum("tokens").over(inside)).join(prefix, [*leaf, "range"])
    last = (F.col("rest") > 0) & (F.col("ahead") + F.col("upto") <= F.col("rest"))
    return placed.select("doc_id", "row_key", *leaf, "tokens", (F.col("epochs") + last.cast("int")).alias("times"))


def take(
    docs: DataFrame, chosen: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source"
) -> DataFrame:
    """The rows of ``docs``, each as often as ``chosen`` says; columns unchanged, whatever their names."""
    key = ["doc_id", "row_key", "lang", "source"]
    picks = chosen.groupBy(*key).agg(F.sum("times").alias("copies"), F.count("*").alias("rows")).filter("copies > 0")
    picks = materialize(picks.select(*[F.col(c).alias(f"p_{c}") for c in key], "copies", "rows"), "picks")
    text = F.coalesce(F.col(text_col), F.lit(""))
    own = [F.col(id_col).cast("long"), F.xxhash64(text), F.coalesce(F.col(lang_col), F.lit("")), F.coalesce(F.col(source_col), F.lit(""))]
    rows = docs.select(F.struct(*[F.col(c) for c in docs.columns]).alias("row"), *[x.alias(c) for x, c in zip(own, key, strict=True)])

    def match(table: DataFrame) -> DataFrame:
        same = F.lit(True)
        for c in key:
            same = same & F.col(c).eqNullSafe(F.col(f"p_{c}"))
        return rows.join(table, same)

    def repeated(table: DataFrame, times: Column) -> DataFrame:
        return table.select("row", F.explode(F.sequence(F.lit(1), times.cast("int"))).alias("nth")).select("row.*")

    even = F.col("copies") % F.col("rows") == 0
    out = repeated(match(picks.filter(even)), F.col("copies") / F.col("rows"))
    uneven = picks.filter(~even)
    if uneven.isEmpty():
        return out
    # equal rows that share out a number of copies: the first ones of a written numbering get one more
    marked = materialize(match(uneven).withColumn("m", F.monotonically_increasing_id()).withColumn("cell", F.shiftright("m", 33)), "uneven")
    cells = marked.groupBy(*key, "cell").agg(F.count("*").alias("n"))
    before = Window.partitionBy(*key).orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    ahead = cells.select(*[F.col(c).alias(f"a_{c}") for c in (*key, "cell")], F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead"))
    at = F.col("cell") == F.col("a_cell")
    for c in key:
        at = at & F.col(c).eqNullSafe(F.col(f"a_{c}"))
    nth = F.row_number().over(Window.partitionBy(*key, "cell").orderBy("m"))
    placed = marked.withColumn("nth", nth).join(ahead, at)
    times = F.floor(F.col("copies") / F.col("rows")) + (F.col("ahead") + F.col("nth") <= F.col("copies") % F.col("rows")).cast("int")
    return out.unionByName(repeated(placed.withColumn("times", times).filter("times > 0"), F.col("times")))
