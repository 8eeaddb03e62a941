"""Miners: unrestricted, within a universe, jointly over datasets; several implementations of each.

Mined itemsets are sorted tuples of item names with exact counts.  The driver holds frequent itemsets and candidates,
never baskets; ``max_itemsets`` bounds them and raises when passed (``mine_joins`` has no such bound: its candidates
stay DataFrames).
"""

from __future__ import annotations

import itertools
import time
from dataclasses import dataclass, field
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..catalog import Catalog
from ..scratch import staged
from .counting import Bitmaps, Itemset, count_itemsets

Counts = dict[Itemset, int]


class TooManyItemsets(RuntimeError):
    """More frequent itemsets or candidates than the driver may hold; mine_joins has no such bound."""


@dataclass
class Target:
    """What one call of a shared scan is to find: itemsets of ``dataset`` at ``threshold``, in ``universe`` if given."""

    dataset: str
    threshold: Fraction
    universe: set[Itemset] | None = None
    level_wise: bool = False  # restricted, but generated level by level


@dataclass
class MiningLog:
    passes: int = 0
    candidates: int = 0
    itemsets: int = 0
    seconds: float = 0.0
    rows: list[dict] = field(default_factory=list)


def next_candidates(level: list[Itemset]) -> list[Itemset]:
    """Joins of itemsets that share all but the last item, whose every part with one item less is in the level."""
    known, out = set(level), []
    for _, group in itertools.groupby(sorted(level), key=lambda s: s[:-1]):
        for a, b in itertools.combinations(list(group), 2):
            c = (*a, b[-1])
            if all(c[:i] + c[i + 1 :] in known for i in range(len(c) - 2)):
                out.append(c)
    return out


def _counts(catalog: Catalog, wanted: dict[str, list[Itemset]]) -> dict[tuple[str, Itemset], int]:
    """Counts of each dataset's candidates; a catalog that remembers scans only for those it has not counted yet."""
    if catalog.counted is None:
        return _scan(catalog, wanted)
    with catalog.counting:
        new = {d: left for d, cs in wanted.items() if (left := [c for c in cs if (d, c) not in catalog.counted])}
        if new:
            catalog.counted.update(_scan(catalog, new))
    return {(d, c): catalog.counted[d, c] for d, cs in wanted.items() for c in cs}


def _scan(catalog: Catalog, wanted: dict[str, list[Itemset]]) -> dict[tuple[str, Itemset], int]:
    if catalog.bits is None:
        return count_itemsets(catalog.only(*wanted), wanted)
    return count_itemsets(catalog.bits_of(list(wanted)), wanted, catalog.tasks)


def _single_counts(catalog: Catalog, least: dict[str, int]) -> dict[tuple[str, str], int]:
    if catalog.counted is not None:
        with catalog.counting:
            new = {d: n for d, n in least.items() if d not in catalog.singles or n < catalog.singles[d][0]}
            for d, n in new.items():
                catalog.singles[d] = n, {}
            for (d, x), n in (_scan_singles(catalog, new) if new else {}).items():
                catalog.singles[d][1][x] = n
            return {(d, x): n for d in least for x, n in catalog.singles[d][1].items() if n >= least[d]}
    return _scan_singles(catalog, least)


def _scan_singles(catalog: Catalog, least: dict[str, int]) -> dict[tuple[str, str], int]:
    if catalog.bits is not None:
        return _packed_singles(catalog, least)
    rows = catalog.only(*least)
    weight = F.sum("weight") if "weight" in rows.columns else F.count("*")
    counted = rows.select("dataset", F.explode("items").alias("item"), *(["weight"] if "weight" in rows.columns else [])).groupBy("dataset", "item").agg(weight.alias("cnt"))
    keep = F.lit(False)
    for d, n in least.items():
        keep = keep | ((F.col("dataset") == d) & (F.col("cnt") >= n))
    return {(r["dataset"], r["item"]): r["cnt"] for r in counted.where(keep).collect()}  # frequent items only


def _packed_singles(catalog: Catalog, least: dict[str, int]) -> dict[tuple[str, str], int]:
    """Every packed row holds the counts of its items; where there are few, adding them up takes no shuffle."""
    rows = catalog.bits_of(list(least))
    out: dict[tuple[str, str], int] = {}
    if catalog.entries <= 1_000_000:
        found = rows.select("dataset", "items", "counts").toArrow()
        for d, items, counts in zip(*(c.to_pylist() for c in found.columns), strict=True):
            for x, n in zip(items, counts, strict=True):
                out[d, x] = out.get((d, x), 0) + n
        return {k: n for k, n in out.items() if n >= least[k[0]]}
    each = rows.select("dataset", F.explode(F.arrays_zip("items", "counts")).alias("x"))
    counted = each.groupBy("dataset", F.col("x.items").alias("item")).agg(F.sum("x.counts").alias("cnt"))
    keep = F.lit(False)
    for d, n in least.items():
        keep = keep | ((F.col("dataset") == d) & (F.col("cnt") >= n))
    return {(r["dataset"], r["item"]): r["cnt"] for r in counted.where(keep).collect()}  # frequent items only


def mine_shared(catalog: Catalog, targets: list[Target], max_len: int = 99, joint: bool = False, max_itemsets: int = 2_000_000, log: MiningLog | None = None) -> list[Counts]:
    """All targets level by level, one scan per level for all of them.

    Universes are counted whole in the first scan, as they are closed and finite already.  ``joint``: an itemset
    goes on only while it is frequent in every target.
    """
    log, began = log or MiningLog(), time.perf_counter()
    out: list[Counts] = [{} for _ in targets]
    least = [catalog.least_count(t.dataset, t.threshold) for t in targets]
    whole = [i for i, t in enumerate(targets) if t.universe is not None and not t.level_wise]
    loops = [i for i in range(len(targets)) if i not in whole]
    if any(targets[i].threshold <= 0 for i in loops):
        raise ValueError("unrestricted mining at zero is every itemset")
    wanted: dict[str, set[Itemset]] = {}
    for i in whole:
        wanted.setdefault(targets[i].dataset, set()).update(targets[i].universe)
    level: list[list[Itemset]] = [[] for _ in targets]
    if loops:
        low: dict[str, int] = {}
        for i in loops:
            low[targets[i].dataset] = min(low.get(targets[i].dataset, least[i]), least[i])
        singles = _single_counts(catalog, low)
        log.passes += 1
        log.candidates += len(singles)
        for i in loops:
            t = targets[i]
            out[i] = {(x,): n for (d, x), n in singles.items() if d == t.dataset and n >= least[i] and (t.universe is None or (x,) in t.universe)}
            level[i] = list(out[i])
    size = 1
    while True:
        if joint and level:
            shared = set(level[0]).intersection(*level[1:])
            level = [[s for s in found if s in shared] for found in level]
        following = []
        for i, t in enumerate(targets):
            cs = next_candidates(level[i]) if size < max_len and i in loops else []
            if t.universe is not None and i in loops:
                cs = [c for c in cs if c in t.universe]
            following.append(cs)
            wanted.setdefault(t.dataset, set()).update(cs)
        total = sum(map(len, wanted.values()))
        if total + sum(map(len, out)) > max_itemsets:
            raise TooManyItemsets(f"{total} candidates of size {size + 1}")
        if not total:
            break
        counts = _counts(catalog, {d: list(c) for d, c in wanted.items()})
        log.passes += 1
        log.candidates += total
        if whole:
            for i in whole:
                t = targets[i]
                out[i] = {c: n for c in t.universe if (n := counts[t.dataset, c]) >= least[i]}
            whole = []
        for i in loops:
            found = {c: n for c in following[i] if (n := counts[targets[i].dataset, c]) >= least[i]}
            out[i].update(found)
            level[i] = list(found)
        size += 1
        wanted = {}
        if not any(level[i] for i in loops):
            break
    if joint:
        both = set(out[0]).intersection(*out[1:]) if out else set()
        out = [{c: n for c, n in found.items() if c in both} for found in out]
    log.itemsets += sum(map(len, out))
    log.seconds += time.perf_counter() - began
    return out


def mine_frequent(catalog: Catalog, dataset: str, threshold, max_len: int = 99, log: MiningLog | None = None) -> Counts:
    """Itemsets of the dataset at or above the threshold."""
    return mine_shared(catalog, [Target(dataset, Fraction(str(threshold)))], max_len, log=log)[0]


def mine_within(catalog: Catalog, dataset: str, threshold, universe: set[Itemset], level_wise: bool = False, log: MiningLog | None = None) -> Counts:
    """The members of a closed universe at or above the threshold; at zero all of them, with their counts."""
    return mine_shared(catalog, [Target(dataset, Fraction(str(threshold)), universe, level_wise)], log=log)[0]


def mine_jointly(catalog: Catalog, thresholds: dict[str, object], max_len: int = 99) -> dict[str, Counts]:
    """Itemsets that are frequent in every listed dataset, each at its own threshold."""
    found = mine_shared(catalog, [Target(d, Fraction(str(t))) for d, t in thresholds.items()], max_len, joint=True)
    return dict(zip(thresholds, found, strict=True))


def support_of(catalog: Catalog, wanted: dict[str, list[Itemset]]) -> dict[tuple[str, Itemset], int]:
    """Exact counts, zeros included."""
    return _counts(catalog, wanted)


def mine_two_pass(catalog: Catalog, dataset: str, threshold, max_len: int = 99, max_itemsets: int = 2_000_000, rows_per_part: int = 200_000) -> Counts:
    """Two scans whatever the longest itemset: what is frequent somewhere is counted everywhere.

    An itemset that reaches the threshold overall reaches it in some part of the baskets, so local winners are enough.
    A part is a whole partition, and baskets are dealt into partitions of about ``rows_per_part`` of them, and of at
    least 100 / threshold: in smaller parts a handful of equal items would already be frequent.
    """
    alpha = Fraction(str(threshold))
    names = [x for _, x in _single_counts(catalog, {dataset: catalog.least_count(dataset, alpha)})]
    p, q = alpha.numerator, alpha.denominator

    def local(batches):
        items, held = pa.array(sorted(names), pa.string()), pa.Table.from_batches(batches) if (batches := list(batches)) else None
        if held is None or not held.num_rows:
            return
        maps = Bitmaps(held.combine_chunks().to_batches()[0], items)
        n = maps.count(maps.datasets[dataset])
        won = maps.frequent(dataset, max(1, -(-n * p // q)), max_len)
        yield pa.RecordBatch.from_arrays([pa.array([[items[i].as_py() for i in c] for c in won], pa.list_(pa.string()))], ["itemset"])

    columns = [c for c in ("dataset", "items", "weight") if c in catalog.baskets.columns]
    least_rows = max(rows_per_part, int(100 / alpha))
    parts = max(1, catalog.sizes[dataset] // least_rows)
    winners = catalog.only(dataset).select(*columns).repartition(parts).mapInArrow(local, "itemset array<string>").distinct()
    candidates = [tuple(r[0]) for r in winners.limit(max_itemsets + 1).collect()]
    if len(candidates) > max_itemsets:
        raise TooManyItemsets(f"more than {max_itemsets} local winners")
    least = catalog.least_count(dataset, alpha)
    return {c: n for (_, c), n in count_itemsets(catalog.only(dataset), {dataset: candidates}).items() if n >= least}


def mine_joins(catalog: Catalog, dataset: str, threshold, max_len: int = 99) -> DataFrame:
    """itemset, cnt by DataFrame operators alone: no candidate leaves the executors, so nothing bounds their number.

    Rows are (prefix, the basket's later items); a level keeps rows whose prefix is frequent and extends each by one item.
    Each level is written, so the next one does not work out those before it again.
    """
    least = catalog.least_count(dataset, Fraction(str(threshold)))
    rows = catalog.only(dataset).select(F.array().cast("array<string>").alias("itemset"), F.col("items").alias("rest"))
    out, size = None, 0
    while size < max_len:
        grown = rows.select("itemset", "rest", F.posexplode("rest").alias("at", "item")).select(
            F.concat("itemset", F.array("item")).alias("itemset"), F.expr("slice(rest, at + 2, greatest(size(rest) - at - 1, 0))").alias("rest")
        )
        grown = staged(grown, "grown")
        frequent = staged(grown.groupBy("itemset").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= least), "frequent")
        size += 1
        if frequent.isEmpty():
            break
        out = frequent if out is None else out.unionByName(frequent)
        rows = grown.join(frequent.select("itemset"), "itemset", "left_semi").where(F.size("rest") > 0)
    return out if out is not None else catalog.spark.createDataFrame([], "itemset array<string>, cnt long")


def mine_fpgrowth(catalog: Catalog, dataset: str, threshold) -> DataFrame:
    """itemset, cnt by MLlib's FP-growth, whose floating threshold is lowered a little and applied again in integers."""
    from pyspark.ml.fpm import FPGrowth

    alpha = Fraction(str(threshold))
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, float(alpha) * (1 - 1e-9))).fit(catalog.only(dataset).select("items"))
    return model.freqItemsets.select(F.array_sort("items").alias("itemset"), F.col("freq").alias("cnt")).where(F.col("cnt") >= catalog.least_count(dataset, alpha))


def mine_vertical(catalog: Catalog, dataset: str, threshold, max_len: int = 99) -> Counts:
    """Transaction lists per item, intersected depth first; for small data and tests, as lists sit on the driver."""
    numbered = catalog.only(dataset).select(F.monotonically_increasing_id().alias("tid"), "items")
    rows = numbered.select("tid", F.explode("items").alias("item"))
    lists = {r["item"]: frozenset(r["tids"]) for r in rows.groupBy("item").agg(F.collect_list("tid").alias("tids")).collect()}
    least, out = catalog.least_count(dataset, Fraction(str(threshold))), {}

    def extend(prefix, tail):
        for k, (x, tids) in enumerate(tail):
            if len(tids) >= least:
                out[*prefix, x] = len(tids)
                if len(prefix) + 1 < max_len:
                    extend((*prefix, x), [(y, tids & other) for y, other in tail[k + 1 :]])

    extend((), sorted(lists.items()))
    return out


def maximal(found: DataFrame) -> DataFrame:
    """Itemsets without a frequent one that is one item larger."""
    parts = found.select(F.explode(F.expr("transform(itemset, x -> array_remove(itemset, x))")).alias("itemset")).distinct()
    return found.join(parts, "itemset", "left_anti")


def closed(found: DataFrame) -> DataFrame:
    """Itemsets without a larger one of the same count."""
    parts = found.select(F.explode(F.expr("transform(itemset, x -> array_remove(itemset, x))")).alias("itemset"), "cnt").distinct()
    return found.join(parts, ["itemset", "cnt"], "left_anti")
