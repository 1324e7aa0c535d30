"""Mixing sources to target weights by hierarchical budgets.

Documents hang under leaves of a tree domain - language - source. The token budget flows
from the root by the weights of each node's children. Where children cannot use their
share - their documents, ``epochs`` times over, hold fewer tokens - the rest goes to their
siblings by weight, and only what a whole subtree cannot use reaches its parent's
siblings. A leaf then takes the prefix of its tokens in a seeded order, epoch after epoch.

Everything is a DataFrame expression. The running sums of a leaf are made over hash buckets
first; only the bucket in which the budget ends is sorted, so a source with a third of
all documents is spread like any other.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kdiff.llm.common import cut, n_words

LEVELS = ("domain", "lang", "source")
MADE = ("domain", "n_tokens", "epoch", "taken")
#: Documents of a leaf that share a bucket, about.
PER_BUCKET = 2_000
#: Leaves whose plan is broadcast (some 20 MB); more of them are joined with salted copies, so a hot leaf is many tasks.
BROADCAST_LEAVES, SALTS = 100_000, 64
#: Hexadecimal digits of a digest that make a document's place in an epoch.
DIGITS = 12


def place(seed: str, epoch, doc_id) -> Column:
    """The place of a document in an epoch's order, below 16 ** DIGITS."""
    digest = F.md5(F.concat_ws("|", F.lit(seed), epoch.cast("string"), doc_id.cast("string")).cast("binary"))
    return F.conv(F.substring(digest, 1, DIGITS), 16, 10).cast("long")


def share(nodes: DataFrame, parent: list[str]) -> DataFrame:
    """``nodes`` (``parent`` columns, weight, supply, budget of the parent) with what each gets, ``own``.

    Each gets min(supply, level * weight) with one level for all siblings, so that
    together they use min(budget, all supply). A weight of 0 or less gets nothing. Shares are whole tokens,
    rounded down.
    """
    weight = F.greatest(F.coalesce("weight", F.lit(0.0)), F.lit(0.0))
    nodes = nodes.withColumn("w_", weight).withColumn("need_", F.when(F.col("w_") > 0, F.col("supply") / F.col("w_")).otherwise(F.lit(0.0)))
    nodes = nodes.withColumn("s_", F.when(F.col("w_") > 0, F.col("supply")).otherwise(0))
    order = Window.partitionBy(*parent).orderBy("need_", *[c for c in LEVELS if c in nodes.columns])
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    everyone = Window.partitionBy(*parent)
    filled = F.coalesce(F.sum("s_").over(before), F.lit(0))
    open_weight = F.sum("w_").over(everyone) - F.coalesce(F.sum("w_").over(before), F.lit(0.0))
    # if this node and all after it are not filled up, the level is what remains over their weight
    level = F.when(open_weight > 1e-12, (F.col("budget") - filled) / open_weight)
    nodes = nodes.withColumn("level_", level).withColumn("fills_", F.col("need_") <= F.col("level_"))
    final = F.min(F.when(~F.col("fills_"), F.struct("need_", *[c for c in LEVELS if c in nodes.columns], "level_"))).over(everyone)["level_"]
    own = F.when(final.isNull(), F.col("s_").cast("double")).otherwise(F.least(F.col("s_").cast("double"), final * F.col("w_")))
    return nodes.withColumn("own", F.greatest(F.floor(own + F.lit(1e-6)), F.lit(0)).cast("long")).drop("w_", "need_", "s_", "level_", "fills_")


class Mixture:
    """A sample of ``docs`` (doc_id, text, lang, source) of ``budget`` tokens, all tokens of ``docs`` by default.

    ``weights`` maps (level, name) to a weight beside its siblings, 1 by default; ``domain`` is a
    Column over ``docs``. Tokens are words. Null languages and sources are leaves under ''. A
    document without words counts as one token. Rows that repeat a doc_id are documents of their own.
    """

    def __init__(self, docs: DataFrame, domain: Column, weights: dict[tuple[str, str], float] | None = None, budget: int | None = None, epochs: int = 3, seed: str = "mix"):
        self.docs, self.epochs, self.seed, self.weights = docs, epochs, seed, weights or {}
        clean = lambda c: F.coalesce(c.cast("string"), F.lit(""))
        self.n_tokens = F.greatest(n_words(F.coalesce("text", F.lit(""))), F.lit(1)).cast("long")
        self.key = F.struct(clean(domain).alias("domain"), clean(F.col("lang")).alias("lang"), clean(F.col("source")).alias("source"))
        #: Everything but the texts, counted once and written; budgets, borders and small results come from it.
        self.light = [c for c in docs.columns if c != "text"]
        self.sized = cut(docs.select(*(F.col(c).alias(f"own_{i}") for i, c in enumerate(self.light)), F.col("doc_id").alias("doc_id_"), self.key.alias("leaf"), self.n_tokens.alias("n_tokens")))
        self.leaves = cut(self.sized.groupBy("leaf").agg(F.sum("n_tokens").alias("supply"), F.count("*").alias("docs")))
        self.budget = budget if budget is not None else (self.leaves.agg(F.sum("supply")).first()[0] or 0)

    def _weight(self, level: str) -> Column:
        out = F.lit(1.0)
        for (at, name), w in sorted(self.weights.items()):
            if at == level:
                out = F.when(F.col(level) == name, F.lit(float(w))).otherwise(out)
        return out

    def budgets(self) -> DataFrame:
        """(domain, lang, source, supply, docs, budget): what each leaf has once over, and gets."""
        leaves = self.leaves.select("leaf.*", "supply", "docs").withColumn("cap", F.col("supply") * self.epochs)
        top = share(leaves.groupBy("domain").agg(F.sum("cap").alias("supply")).withColumns({"weight": self._weight("domain"), "budget": F.lit(self.budget), "root_": F.lit(0)}), ["root_"])
        middle = leaves.groupBy("domain", "lang").agg(F.sum("cap").alias("supply")).join(top.select("domain", F.col("own").alias("budget")), "domain")
        middle = share(middle.withColumn("weight", self._weight("lang")), ["domain"])
        low = leaves.select(*LEVELS, F.col("supply").alias("once"), "docs", F.col("cap").alias("supply")).join(middle.select("domain", "lang", F.col("own").alias("budget")), ["domain", "lang"])
        low = share(low.withColumn("weight", self._weight("source")), ["domain", "lang"])
        return low.select(*LEVELS, F.col("once").alias("supply"), "docs", F.col("own").alias("budget"))

    def plan(self) -> DataFrame:
        """One row for each leaf with a budget: whole epochs, the tokens of the last one, and its number of buckets."""
        b = self.budgets().where("budget > 0")
        whole = F.floor(F.col("budget") / F.col("supply")).cast("int")
        buckets = F.greatest(F.ceil(F.col("docs") / F.lit(PER_BUCKET)), F.lit(1)).cast("long")
        return b.select(F.struct(*LEVELS).alias("leaf"), "budget", "supply", whole.alias("whole"), (F.col("budget") - whole * F.col("supply")).alias("rest"), buckets.alias("buckets"))

    def _with(self, rows: DataFrame, plan: DataFrame, few: bool) -> DataFrame:
        """``rows`` with their leaf's plan."""
        if few:
            return rows.join(F.broadcast(plan), "leaf")
        salted = plan.withColumn("salt_", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        own = F.pmod(F.xxhash64("doc_id_", "n_tokens"), F.lit(SALTS)).cast("int")
        return rows.withColumn("salt_", own).join(salted, ["leaf", "salt_"]).drop("salt_")

    def chosen(self, *keep: str) -> DataFrame:
        """Rows of the mixture: ``keep`` columns, domain, n_tokens, epoch, and taken, the tokens within the budget.

        A document comes once for each epoch that reaches it; the last of a leaf may be taken in part. A
        column of ``docs`` that has one of these names can't be kept along; ``documents`` keeps any.
        """
        return self._chosen(keep).toDF(*keep, *MADE)

    def documents(self) -> DataFrame:
        """The rows of ``docs`` in the mixture, all columns as they were, once for each epoch that reaches them."""
        out = self._chosen(self.docs.columns)
        return out.select(*out.columns[: len(self.docs.columns)]).toDF(*self.docs.columns)

    def _chosen(self, keep) -> DataFrame:
        plan = cut(self.plan())
        bucket = lambda: F.floor(F.col("place_") * F.col("buckets") / F.lit(float(16**DIGITS))).cast("long")
        few = plan.count() <= BROADCAST_LEAVES
        placed = self._with(self.sized.select("doc_id_", "leaf", "n_tokens"), plan.where("rest > 0"), few).withColumn("place_", place(self.seed, F.col("whole"), F.col("doc_id_"))).withColumn("bucket_", bucket())
        sums = placed.groupBy("leaf", "bucket_", "rest").agg(F.sum("n_tokens").alias("t"))
        w = Window.partitionBy("leaf").orderBy("bucket_").rowsBetween(Window.unboundedPreceding, -1)
        edge = sums.withColumn("before_", F.coalesce(F.sum("t").over(w), F.lit(0))).where("before_ < rest").groupBy("leaf").agg(F.max("bucket_").alias("edge"), F.max("before_").alias("before_"))
        if set(keep) <= set(self.light):
            full = self.sized.select(*(F.col(f"own_{self.light.index(c)}").alias(f"own_{i}") for i, c in enumerate(keep)), "doc_id_", "leaf", "n_tokens")
        else:  # texts are kept along, so they are read again
            full = self.docs.select(*(F.col(c).alias(f"own_{i}") for i, c in enumerate(keep)), F.col("doc_id").alias("doc_id_"), self.key.alias("leaf"), self.n_tokens.alias("n_tokens"))
        joined = self._with(full, plan.join(edge, "leaf", "left"), few)
        joined = joined.withColumn("place_", place(self.seed, F.col("whole"), F.col("doc_id_"))).withColumn("bucket_", bucket())
        made = [F.col(f"own_{i}") for i in range(len(keep))] + [F.col("leaf.domain").alias("domain"), F.col("n_tokens")]
        last = F.when(F.col("bucket_") < F.col("edge"), F.array(F.col("whole"))).otherwise(F.array().cast("array<int>"))
        earlier = F.when(F.col("whole") > 0, F.sequence(F.lit(0), F.col("whole") - 1)).otherwise(F.array().cast("array<int>"))
        sure = joined.withColumn("epoch", F.explode(F.concat(earlier, last))).select(*made, "epoch", F.col("n_tokens").alias("taken"))
        order = Window.partitionBy("leaf").orderBy("place_", "doc_id_", "n_tokens").rowsBetween(Window.unboundedPreceding, -1)
        border = joined.where("bucket_ = edge").withColumn("at_", F.col("before_") + F.coalesce(F.sum("n_tokens").over(order), F.lit(0))).where("at_ < rest")
        return sure.union(border.select(*made, F.col("whole").alias("epoch"), F.least("n_tokens", F.col("rest") - F.col("at_")).alias("taken")))


def default_domain() -> Column:
    """Domain of the test tables' sources: four groups by the source's number, 'other' without one."""
    number = F.regexp_extract(F.coalesce("source", F.lit("")), "([0-9]+)$", 1)
    return F.when(number == "", "other").otherwise(F.element_at(F.array(*map(F.lit, ("web", "books", "code", "talk"))), (number.cast("int") % 4 + 1).cast("int")))
