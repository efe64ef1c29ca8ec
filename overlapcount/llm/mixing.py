"""Mixing sources to target weights by hierarchical budgeting over a domain-language-source tree.

The token budget flows from the root to the leaves in proportion to the weights. A leaf can give its
tokens ``max_epochs`` times. What a leaf cannot give goes to its siblings, in proportion to their weights, before it goes
up to the siblings of its parent, and so on. Each leaf then gives the prefix of its documents in
the order of a seeded hash, anew for each epoch, that fills its budget.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .batches import checkpointed

PATH = ["domain", "lang", "source"]
#: A leaf's tokens are summed by slots, so many hex digits of the hash order; the slot where the budget ends is cut anew, so many times in all.
DIGITS, LEVELS = 2, 3
#: Leaves up to which a row a leaf is broadcast; more are joined as any table.
LEAVES = 1 << 16
UNKNOWN = "unknown"
Node = tuple[str, ...]


def capacities(tokens: dict[Node, int], max_epochs: float) -> dict[Node, float]:
    """Most tokens that each node of the tree can give."""
    out: dict[Node, float] = defaultdict(float)
    for leaf, n in tokens.items():
        for depth in range(len(leaf) + 1):
            out[leaf[:depth]] += n * max_epochs
    return out


def budgets(tokens: dict[Node, int], weight: Callable[[Node], float], total: float, max_epochs: float = 1.0) -> dict[Node, float]:
    """The budget of each leaf. ``weight`` is a node's share among its siblings; nodes of weight zero get nothing."""
    room, children = capacities(tokens, max_epochs), defaultdict(set)
    for leaf in tokens:
        for depth in range(len(leaf)):
            children[leaf[:depth]].add(leaf[: depth + 1])
    usable: dict[Node, float] = {}

    def reach(node: Node) -> float:
        below = [reach(c) for c in sorted(children[node]) if weight(c) > 0] if children[node] else [room[node]]
        usable[node] = sum(below)
        return usable[node]

    reach(())
    out = dict.fromkeys(tokens, 0.0)

    def pour(node: Node, amount: float) -> None:
        if node in out:
            out[node] = amount
            return
        open_, left = [c for c in sorted(children[node]) if weight(c) > 0], amount
        share = dict.fromkeys(open_, 0.0)
        while open_:
            sum_ = sum(weight(c) for c in open_)
            full = [c for c in open_ if left * weight(c) / sum_ >= usable[c]]
            if not full:
                share |= {c: left * weight(c) / sum_ for c in open_}
                break
            for c in full:
                share[c] = usable[c]
            left -= sum(usable[c] for c in full)
            open_ = [c for c in open_ if c not in full]
        for c, s in share.items():
            pour(c, s)

    pour((), min(total, usable[()]))
    return out


def token_count(text: Column) -> Column:
    """Words of a text, cut at ASCII white space."""
    trimmed = F.regexp_replace(F.coalesce(text, F.lit("")), r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "")
    return F.when(trimmed == "", 0).otherwise(F.size(F.split(trimmed, r"[\x20\x09-\x0D]+"))).cast("bigint")


def leaf_columns(docs: DataFrame, domain: Column | None = None) -> list[Column]:
    own = {"domain": F.lit("text") if domain is None else domain}
    return [F.coalesce(own[c] if c in own else F.col(c).cast("string") if c in docs.columns else F.lit(UNKNOWN), F.lit(UNKNOWN)).alias(f"_{c}") for c in PATH]


def narrowed(rows: DataFrame, leaf: list[str], small: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The rows of each leaf's slot in which its budget ends, with ``_before`` raised by the tokens of the slots ahead of it.

    Leaves without a budget drop out. The window sees one row a slot.
    """
    slots = rows.groupBy(*leaf, "_slot").agg(F.sum("n_tokens").alias("n"), F.first("_rest").alias("_rest"), F.first("_before").alias("_start"))
    ahead = F.sum("n").over(Window.partitionBy(*leaf).orderBy("_slot").rowsBetween(Window.unboundedPreceding, -1))
    open_ = slots.withColumn("_ahead", F.col("_start") + F.coalesce(ahead, F.lit(0))).filter("_ahead < _rest")
    cut = open_.groupBy(*leaf).agg(F.max("_slot").alias("_slot"), F.max("_ahead").alias("_before"))
    return rows.drop("_before").join(small(cut), [*leaf, "_slot"])


def mix(
    docs: DataFrame, weights: dict[Node, float] | None = None, share: float = 0.9, max_epochs: float = 1.0, seed: int = 42,
    domain: Column | None = None, tokens: Column | None = None,
) -> DataFrame:
    """The rows of ``docs`` that the mix takes, with ``copies`` (times taken) and ``n_tokens``.

    ``weights`` maps nodes, as (domain,), (domain, lang) or (domain, lang, source), to weights among siblings;
    nodes it lacks weigh as many tokens as they have. The budget is ``share`` of all tokens. A leaf takes whole documents from the
    start of each epoch's order while the sum before them is under its budget; so documents without tokens
    at the start of an order come along. Rows equal in id and text have one place in the order and are taken
    together, so the budget is passed by less than one document or one such group. The order is that of a hash of
    the id, or of the text where there is no id, so rows without one spread like others. Null lang or source form the leaf ``unknown``; columns
    named copies and n_tokens are replaced. The driver holds the tree, some hundred bytes a leaf.
    """
    names = [c for c in docs.columns if c not in ("copies", "n_tokens")]
    leaf = [f"_{c}" for c in PATH]
    count = token_count(F.col("text")) if tokens is None else tokens
    text = F.xxhash64(F.coalesce("text", F.lit("")))
    facts = [*leaf_columns(docs, domain), count.alias("n_tokens"), F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("text "), text.cast("string"))).alias("_id"), text.alias("_text")]
    rows = docs.select(*names, *facts)
    stats = checkpointed(rows.select(*leaf, "n_tokens", "_id", "_text"))
    sizes = {tuple(r[:3]): int(r.n) for r in stats.groupBy(*leaf).agg(F.sum("n_tokens").alias("n")).collect()}
    if not sizes:
        return docs.select(*names, F.lit(0).alias("copies"), F.lit(0).cast("bigint").alias("n_tokens")).limit(0)
    held = capacities(sizes, 1.0)
    given = budgets(sizes, lambda n: (weights or {}).get(n, held[n]), share * held[()], max_epochs)
    plan = [(*k, int(given[k] // n) if n else 0, float(given[k] - (given[k] // n) * n) if n else 0.0) for k, n in sizes.items()]
    goal = docs.sparkSession.createDataFrame(plan, ", ".join(f"{c} string" for c in leaf) + ", _whole int, _rest double")
    # whole epochs need no order; in the last one, digits of the hash narrow the place where the budget ends, which alone is put in order
    key = lambda: F.sha2(F.concat_ws("|", F.lit(str(seed)), F.col("_whole").cast("string"), F.col("_id")), 256)
    small = F.broadcast if len(sizes) <= LEAVES else lambda f: f
    # rows equal in id and text are one from here on
    equal = stats.groupBy(*leaf, "_id", "_text").agg(F.sum("n_tokens").alias("n_tokens"))
    left = equal.join(small(goal), leaf).withColumn("_key", key()).withColumn("_before", F.lit(0).cast("bigint"))
    for level in range(LEVELS):
        left = checkpointed(narrowed(left.withColumn("_slot", F.substring("_key", 1 + DIGITS * level, DIGITS)), leaf, small))
    inner = F.coalesce(F.sum("n_tokens").over(Window.partitionBy(*leaf).orderBy("_key", "_text", "n_tokens").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    edge = left.withColumn("_sum", F.col("_before") + inner).filter(F.col("_sum") < F.col("_rest"))
    # where the budget ends within a leaf: the last key that is taken, and how many rows of it
    ends = edge.groupBy(*leaf).agg(F.max(F.struct("_key", "_text")).alias("_end"))
    goal = small(checkpointed(goal.join(ends, leaf, "left")))
    out = rows.join(goal, leaf).withColumn("_key", key())
    partly = F.coalesce(F.struct("_key", "_text") <= F.col("_end"), F.lit(False))
    return out.withColumn("copies", F.col("_whole") + partly.cast("int")).filter("copies > 0").select(*names, "copies", "n_tokens")
