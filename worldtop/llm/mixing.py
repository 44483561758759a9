"""Mixing sources to target weights by hierarchical budgets, in DataFrame operations only.

Budgets go down a tree of domains, languages and sources.  At each node the children share its budget by
weight; a child that holds less gets all it holds, and the rest is shared anew among its siblings (water
filling), so a shortage leaves a node only if the whole node is short.  A leaf holds its tokens once for each
allowed epoch.  Its documents are taken in the seeded order of epoch 0, then of epoch 1, and so on, as far as
whole documents fit the budget.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace, maybe_broadcast

PRIME = 2147483647
LEVELS = ("domain", "lang", "source")
#: Leaves are cut into so many ranges of the seeded order; only the one where the budget ends is ordered row by row.
RANGES = 1024


@dataclass(frozen=True)
class Mix:
    """Share of all tokens (per mille), epochs allowed, seed, and integer weights by level and name (else 1)."""

    per_mille: int = 600
    max_epochs: int = 2
    seed: int = 13
    weights: dict[str, dict[str, int]] = field(default_factory=dict)
    domains: int = 4

    def weight(self, level: str) -> Column:
        known = self.weights.get(level, {})
        return F.coalesce(*[F.when(F.col(level) == name, F.lit(w)) for name, w in known.items()], F.lit(1)).cast("bigint")


def tokens_of(text: Column) -> Column:
    """Words: runs of signs other than space and \\t..\\r."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def keyed(documents: DataFrame, mix: Mix) -> DataFrame:
    """Rows with domain, lang, source (null: `none`) and tokens.

    A domain is the group of sources whose number has the same remainder modulo mix.domains; sources without a
    number form the domain `d-`.
    """
    number = F.expr("try_cast(regexp_extract(source, '([0-9]{1,9})$', 1) as bigint)")
    return documents.withColumns(
        {
            "domain": F.concat(F.lit("d"), F.coalesce((number % mix.domains).cast("string"), F.lit("-"))),
            "lang": F.coalesce("lang", F.lit("none")),
            "source": F.coalesce("source", F.lit("none")),
            "tokens": tokens_of(F.col("text")),
        }
    )


def fill(children: DataFrame, parent: list[str], name: str, mix: Mix) -> DataFrame:
    """Share `budget` among each parent's children by weight, none getting over its `supply`; rounded down."""
    group = W.partitionBy(*parent) if parent else W.partitionBy(F.lit(0))
    order = group.orderBy(F.col("supply") / F.col("weight"), name)
    before, after = order.rowsBetween(W.unboundedPreceding, -1), order.rowsBetween(0, W.unboundedFollowing)
    rows = children.withColumn("weight", mix.weight(name)).where("weight > 0")
    rows = rows.withColumns({"held": F.coalesce(F.sum("supply").over(before), F.lit(0)), "heavy": F.sum("weight").over(after)})
    rows = rows.withColumn("whole", F.expr("supply * heavy <= (budget - held) * weight"))
    rows = rows.withColumns({"taken": F.sum(F.when(F.col("whole"), F.col("supply")).otherwise(0)).over(group), "left": F.sum(F.when(F.col("whole"), 0).otherwise(F.col("weight"))).over(group)})
    rows = rows.withColumn("budget", F.expr("if(whole, supply, (budget - taken) * weight div left)"))
    return rows.drop("weight", "held", "heavy", "whole", "taken", "left")


def budgets(rows: DataFrame, mix: Mix) -> DataFrame:
    """domain, lang, source, own (tokens of one epoch), budget of each leaf.

    A leaf that weighs nothing, by itself or above, supplies nothing, so that its share goes to its siblings and
    then to those of its ancestors.
    """
    weighed = F.least(*[mix.weight(level) for level in LEVELS]) > 0
    leaves = rows.groupBy(*LEVELS).agg(F.sum("tokens").alias("own")).withColumn("supply", F.when(weighed, F.col("own") * mix.max_epochs).otherwise(F.lit(0)).cast("bigint"))
    top = leaves.groupBy("domain").agg(F.sum("supply").alias("supply"))
    total = leaves.agg((F.sum("own") * mix.per_mille).alias("t")).select(F.expr("t div 1000").alias("budget"))
    top = fill(top.join(F.broadcast(total)), [], "domain", mix)
    middle = leaves.groupBy("domain", "lang").agg(F.sum("supply").alias("supply")).join(top.select("domain", "budget"), "domain")
    middle = fill(middle, ["domain"], "lang", mix)
    return fill(leaves.join(middle.select("domain", "lang", "budget"), ["domain", "lang"]), ["domain", "lang"], "source", mix).select(*LEVELS, "own", "budget")


def place(epoch: Column, mix: Mix) -> Column:
    """Seeded place of a document in an epoch's order, 0 to PRIME - 1."""
    start = F.pmod(F.coalesce(F.col("doc_id"), F.lit(0)).cast("bigint"), F.lit(PRIME)) * 48271 + epoch.cast("bigint") * 69621 + mix.seed * 16807
    a = F.pmod(start, F.lit(PRIME).cast("bigint"))
    return F.pmod(a * a, F.lit(PRIME).cast("bigint"))


def select(documents: DataFrame, mix: Mix) -> DataFrame:
    """The chosen rows, with domain, epoch and tokens; a row is there once for each epoch that takes it.

    All columns of documents are kept, whatever their names; those called domain, epoch or tokens are replaced, null
    lang and source become `none`.  Null ids take the place of id 0, null and empty texts weigh no token; rows of
    equal place are taken by id, tokens and text, so repeated rows are interchangeable.  A leaf of weight 0 or
    without tokens gives nothing.  An empty table gives an empty result.
    """
    work = Workspace(documents.sparkSession, "mixing")
    own = ["doc_id", "text", "lang", "source", "domain", "epoch", "tokens"]
    others = [c for c in documents.columns if c.lower() not in own]
    named = keyed(documents, mix)
    rows = named.select("doc_id", "text", *LEVELS, "tokens", F.struct(*[F.col(f"`{c}`") for c in others] or [F.lit(0).alias("none")]).alias("mix_others"))
    sizes = work.keep(rows.select("doc_id", *LEVELS, "tokens"), "sizes")
    plan = budgets(sizes, mix).where("own > 0 and budget > 0")
    plan = plan.select(*LEVELS, F.expr("cast(budget div own as int)").alias("mix_full"), F.expr("budget % own").alias("mix_rest"))
    plan = work.keep(plan, "plan")
    leaves = plan.count()

    def dealt(df: DataFrame) -> DataFrame:
        """Rows once for each epoch that takes some of the leaf, with their range of its order."""
        out = df.join(maybe_broadcast(plan, leaves, 100_000), list(LEVELS))
        epochs = F.sequence(F.lit(0), F.when(F.col("mix_rest") > 0, F.col("mix_full")).otherwise(F.col("mix_full") - 1))
        out = out.where("mix_full > 0 or mix_rest > 0").withColumn("epoch", F.explode(epochs)).withColumn("mix_place", place(F.col("epoch"), mix))
        return out.withColumn("mix_range", F.floor(F.col("mix_place") / F.lit(PRIME // RANGES + 1)).cast("int"))

    ends = dealt(sizes).where("epoch = mix_full").groupBy(*LEVELS, "mix_range").agg(F.sum("tokens").alias("mix_sum"), F.first("mix_rest").alias("rest"))
    order = W.partitionBy(*LEVELS).orderBy("mix_range").rowsBetween(W.unboundedPreceding, -1)
    ends = ends.withColumn("mix_before", F.coalesce(F.sum("mix_sum").over(order), F.lit(0))).where("mix_before <= rest")
    ends = work.keep(ends.select(*LEVELS, "mix_range", "mix_before", (F.col("mix_before") + F.col("mix_sum") <= F.col("rest")).alias("mix_all")), "ends")
    ranges = ends.count()

    rest = dealt(rows).where("epoch = mix_full").join(maybe_broadcast(ends, ranges, 100_000), [*LEVELS, "mix_range"])
    within = W.partitionBy(*LEVELS, "mix_range").orderBy("mix_place", "doc_id", "tokens", "text").rowsBetween(W.unboundedPreceding, 0)
    cut = rest.where("not mix_all").withColumn("mix_sum", F.sum("tokens").over(within) + F.col("mix_before")).where("mix_sum <= mix_rest")
    keep = [F.col(f"mix_others.`{c}`").alias(c) if c in others else F.col(c) for c in dict.fromkeys([c if c in others else c.lower() for c in documents.columns] + ["domain", "epoch", "tokens"])]
    chosen = [dealt(rows).where("epoch < mix_full"), rest.where("mix_all"), cut]
    return chosen[0].select(keep).unionByName(chosen[1].select(keep)).unionByName(chosen[2].select(keep))
