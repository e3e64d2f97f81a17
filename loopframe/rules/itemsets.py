"""Frequent item sets, level by level, as a recursive table of growing arrays."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from loopframe.core.state import materialise

COUNTING = ("tidjoin", "containment", "tidlist", "unnest", "trie")


def baskets(sales: DataFrame, *, distinct: bool = True, all_tids: DataFrame | None = None) -> DataFrame:
    """(tid, items): one sorted array per cart; ``all_tids`` adds empty carts."""
    collect = F.collect_set if distinct else F.collect_list
    carts = sales.dropna(subset=["tid", "item"]).groupBy("tid").agg(F.array_sort(collect("item")).alias("items"))
    if all_tids is None:
        return carts
    empty = F.expr(f"cast(array() as {carts.schema['items'].dataType.simpleString()})")
    return all_tids.select("tid").distinct().join(carts, "tid", "left").select("tid", F.coalesce("items", empty).alias("items"))


def threshold(min_support: float, support_kind: str, total_carts: int | None) -> int:
    """The least count that is frequent; a fraction counts all carts, empty ones too."""
    if support_kind == "count":
        return int(math.ceil(min_support))
    if total_carts is None:
        raise ValueError("a fraction needs total_carts")
    return max(1, int(math.ceil(min_support * total_carts - 1e-9)))


def _last(items: str = "items"):
    return F.element_at(items, -1)


def _subsets_frequent(candidates: DataFrame, level: DataFrame) -> DataFrame:
    """Candidates all of whose subsets with one item less are sets of the level before."""
    less = candidates.select("items", F.explode(F.transform(F.sequence(F.lit(0), F.size("items") - 1), lambda k: F.filter("items", lambda x, j: j != k))).alias("sub"))
    held = less.join(level.select(F.col("items").alias("sub")), "sub", "left_semi").groupBy("items").count()
    return held.filter(F.col("count") == F.size("items")).select("items")


def apriori(
    sales: DataFrame, min_support: float, *, support_kind: str = "count", total_carts: int | None = None, counting: str = "tidjoin", prune: str = "prefix",
    duplicates: str = "ignore", max_size: int | None = None, candidates: str = "item",
) -> DataFrame:
    """(items, size, support): every frequent set, arrays in ascending order.

    ``counting``: "tidjoin" carries (set, cart) rows and joins them with the
    cart's larger items, so only sets that occur are counted; "tidlist"
    intersects arrays of carts; "containment" tests each candidate against each
    cart; "unnest" does so by exploding carts; "trie" counts by a prefix tree per
    partition.  ``prune`` "subsets" drops candidates with an infrequent subset
    before counting; "prefix" relies on prefix and last item.  ``candidates`` "prefix"
    joins sets that share all but the last item.  ``duplicates`` "rows" counts
    single items by rows, "multiset" counts a set as often as a cart has all of
    its items.
    """
    if counting not in COUNTING or duplicates not in ("ignore", "rows", "multiset") or prune not in ("prefix", "subsets"):
        raise ValueError("unknown counting, duplicates or prune")
    least = threshold(min_support, support_kind, total_carts)
    rows = sales.select("tid", "item").dropna()
    if duplicates == "multiset":
        rows = materialise(rows.groupBy("tid", "item").agg(F.count(F.lit(1)).alias("times")), "sales")
    else:
        counted = rows.groupBy("item").count() if duplicates == "rows" else None
        rows = materialise(rows.distinct().withColumn("times", F.lit(1).cast("long")), "sales")
    if duplicates != "rows":
        counted = rows.groupBy("item").agg(F.sum("times").alias("count"))
    singles = materialise(counted.filter(F.col("count") >= least).select("item", F.col("count").alias("support")), "singles")
    level = singles.select(F.array("item").alias("items"), "support")
    levels, size = [level], 1
    kept = materialise(rows.join(singles.select("item"), "item"), "sales")  # items below the threshold are in no set
    carried = kept.select(F.array("item").alias("items"), "tid", "times")
    carts = None
    if counting in ("containment", "unnest", "trie"):
        if duplicates == "multiset":
            raise ValueError("multiset counting needs tidjoin or tidlist")
        # Equal carts are tested once and count as often as they occur.
        whole = kept.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("cart"))
        carts = materialise(whole.groupBy("cart").agg(F.count(F.lit(1)).alias("many")), "carts")
    masks = _masks(singles) if counting == "containment" else None
    if masks is not None:
        carts = materialise(masks(carts, "cart", "c").drop("cart"), "carts")
    lists = kept.groupBy("item").agg(F.collect_list("tid").alias("tids")) if counting == "tidlist" else None
    state = lists.select(F.array("item").alias("items"), "tids") if lists is not None else None
    while max_size is None or size < max_size:
        size += 1
        if counting == "tidjoin":
            grown = (
                carried.alias("a").join(kept.select(F.col("tid").alias("t"), F.col("item").alias("next"), F.col("times").alias("more")), F.col("tid") == F.col("t"))
                .filter(F.col("next") > _last())
                .select(F.array_append("items", F.col("next")).alias("items"), "tid", F.least("times", "more").alias("times"))
            )
            if prune == "subsets":
                grown = grown.join(_subsets_frequent(grown.select("items").distinct(), level), "items", "left_semi")
            grown = materialise(grown, "grown")
            level = materialise(grown.groupBy("items").agg(F.sum("times").alias("support")).filter(F.col("support") >= least), "level")
            carried = grown.join(level.select("items"), "items", "left_semi")
        elif counting == "tidlist":
            if duplicates == "multiset":
                raise ValueError("multiset counting needs tidjoin")
            grown = (
                state.join(lists.select("item", F.col("tids").alias("more")), F.col("item") > _last())
                .select(F.array_append("items", F.col("item")).alias("items"), F.array_intersect("tids", "more").alias("tids"))
                .filter(F.size("tids") >= least)
            )
            state = materialise(grown, "tidlists")
            level = state.select("items", F.size("tids").cast("long").alias("support"))
        else:
            if candidates == "prefix" and size > 2:
                other = level.select(F.slice("items", 1, size - 2).alias("p"), _last().alias("item"))
                found = level.join(other, (F.slice("items", 1, size - 2) == F.col("p")) & (F.col("item") > _last()))
            else:
                found = level.join(singles.select("item"), F.col("item") > _last())
            found = found.select(F.array_append("items", F.col("item")).alias("items"))
            if prune == "subsets":
                found = _subsets_frequent(found, level)
            found = materialise(found, "candidates")
            level = materialise(_count(found, carts, counting, size, masks).filter(F.col("support") >= least), "level")
        if level.isEmpty():
            break
        levels.append(level)
    out = levels[0]
    for more in levels[1:]:
        out = out.unionByName(more.select("items", "support"))
    return out.select("items", F.size("items").alias("size"), F.col("support").cast("long").alias("support"))


def _masks(singles: DataFrame, words: int = 16):
    """What adds to rows with an array of items its set as bits, 63 a column; none for more than ``words`` columns of items."""
    many = singles.count()
    if many > 63 * words or not many:
        return None
    coded = materialise(singles.select(F.col("item").alias("_item"), (F.row_number().over(Window.orderBy("item")) - 1).alias("_bit")), "bits")
    width = (many + 62) // 63

    def add(rows: DataFrame, items: str, name: str) -> DataFrame:
        said = rows.select(items, F.explode(items).alias("_one")).join(F.broadcast(coded), F.col("_one") == F.col("_item"))
        bits = [F.when(F.floor(F.col("_bit") / 63) == k, F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("_bit") % 63).cast("int"))).otherwise(F.lit(0).cast("long")) for k in range(width)]
        held = said.groupBy(items).agg(*[F.bit_or(b).alias(f"{name}{k}") for k, b in enumerate(bits)])
        return rows.join(held, items)

    add.width = width
    return add


def _count(found: DataFrame, carts: DataFrame, counting: str, size: int, masks=None) -> DataFrame:
    """(items, support) of candidates of one size over (cart, many)."""
    if counting == "containment":
        if masks is None:
            inside = F.size(F.array_except("items", "cart")) == 0
        else:
            found = masks(found, "items", "f")
            inside = reduce(lambda a, b: a & b, [F.col(f"f{k}").bitwiseAND(F.col(f"c{k}")) == F.col(f"f{k}") for k in range(masks.width)])
        return carts.join(F.broadcast(found), inside).groupBy("items").agg(F.sum("many").alias("support"))
    if counting == "unnest":
        said = found.select("items", F.explode("items").alias("item"))
        held = carts.select("cart", "many", F.explode("cart").alias("item")).join(said, "item").groupBy("items", "cart").agg(F.count(F.lit(1)).alias("count"), F.first("many").alias("many"))
        return held.filter(F.col("count") == size).groupBy("items").agg(F.sum("many").alias("support"))
    return trie_counts(found, carts)


def trie_counts(found: DataFrame, carts: DataFrame) -> DataFrame:
    """Supports by a prefix tree of the candidates, walked by each cart; partial counts per partition, then a sum.

    The tree is sent to tasks: it holds the candidates of one level, which the
    caller's threshold bounds.
    """
    tree: dict = {}
    for r in found.select("items").collect():
        at = tree
        for x in r["items"]:
            at = at.setdefault(x, {})
    shared = found.sparkSession.sparkContext.broadcast(tree)
    item = found.schema["items"].dataType.simpleString()

    def run(frames):
        import pandas as pd

        totals: dict[tuple, int] = {}

        def walk(at: dict, cart, start: int, path: tuple, many: int) -> None:
            for k in range(start, len(cart)):
                below = at.get(cart[k])
                if below is not None:
                    if below:
                        walk(below, cart, k + 1, (*path, cart[k]), many)
                    else:
                        key = (*path, cart[k])
                        totals[key] = totals.get(key, 0) + many

        for frame in frames:
            for cart, many in zip(frame["cart"], frame["many"], strict=True):
                walk(shared.value, list(cart), 0, (), many)
        if totals:
            yield pd.DataFrame({"items": [list(k) for k in totals], "n": list(totals.values())})

    parts = carts.select("cart", "many").mapInPandas(run, f"items {item}, n long")
    return parts.groupBy("items").agg(F.sum("n").alias("support"))


def level_log(sales: DataFrame, min_support: int) -> DataFrame:
    """(size, candidates, frequent): sets that occur and sets that are frequent, per level of the tid join."""
    found = apriori(sales, min_support)
    rows = materialise(sales.select("tid", "item").dropna().distinct(), "sales")
    out = found.groupBy("size").agg(F.count(F.lit(1)).alias("frequent"))
    seen, level = [(1, rows.select("item").distinct().count())], None
    singles = found.filter("size = 1").select(F.get("items", F.lit(0)).alias("item"))
    kept = materialise(rows.join(singles, "item"), "sales")
    top = found.agg(F.max("size")).first()[0] or 0
    carried = kept.select(F.array("item").alias("items"), "tid")
    for size in range(2, top + 2):
        level = materialise(
            carried.join(kept.select(F.col("tid").alias("t"), F.col("item").alias("next")), F.col("tid") == F.col("t"))
            .filter(F.col("next") > _last()).select(F.array_append("items", F.col("next")).alias("items"), "tid"), "grown"
        )
        seen.append((size, level.select("items").distinct().count()))
        carried = level.join(found.select("items"), "items", "left_semi")
    log = sales.sparkSession.createDataFrame(seen, "size int, candidates long")
    return log.join(out, "size", "left").select("size", "candidates", F.coalesce("frequent", F.lit(0)).cast("long").alias("frequent")).filter("candidates > 0")


def _supersets(itemsets: DataFrame) -> DataFrame:
    """(items, support above): each frequent set that is another's subset with one item less, with that one's support."""
    drop = F.transform(F.sequence(F.lit(0), F.size("items") - 1), lambda k: F.filter("items", lambda x, j: j != k))
    return itemsets.filter("size > 1").select(F.explode(drop).alias("sub"), F.col("support").alias("above"))


def maximal_itemsets(itemsets: DataFrame) -> DataFrame:
    """Frequent sets with no frequent superset."""
    return itemsets.join(_supersets(itemsets).select(F.col("sub").alias("items")).distinct(), "items", "left_anti").select(*itemsets.columns)


def closed_itemsets(itemsets: DataFrame) -> DataFrame:
    """Frequent sets with no superset of the same support."""
    top = _supersets(itemsets).groupBy("sub").agg(F.max("above").alias("above"))
    joined = itemsets.join(top, F.col("items") == F.col("sub"), "left")
    return joined.filter(F.col("above").isNull() | (F.col("above") < F.col("support"))).select(*itemsets.columns)
