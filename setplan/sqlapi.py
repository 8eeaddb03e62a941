"""The SQL route: the session's parser reads the question, the engine finds a finite slice, the SQL then runs on it.

The virtual relation is ``itemset_wide`` (itemset, supp_<dataset> ...).  In the condition, ``derived_support(supp_a, supp_b)``
is the support in a union, ``increasing(...)`` and ``decreasing(...)`` compare neighbours, ``at_least(k, threshold, ...)``
counts datasets.  ``itemset_long`` (dataset, itemset, supp) takes ``supp >= threshold``, optionally ``dataset IN (...)``,
and ``GROUP BY itemset HAVING count(*) >= k``.  Only the WHERE is answered by the engine: select list, grouping, HAVING,
order and limit are those of the parsed plan.
"""

from __future__ import annotations

import re
from fractions import Fraction

from pyspark.sql import DataFrame

from .catalog import Catalog
from .conditions import And, AtLeast, Compare, Condition, Not, Or, Trend, datasets_of
from .runner import ask, ask_at_least

_MIRROR = {">=": "<=", "<=": ">=", ">": "<", "<": ">", "=": "="}
_NODES = {"GreaterThanOrEqual": ">=", "GreaterThan": ">", "LessThanOrEqual": "<=", "LessThan": "<", "EqualTo": "="}


def _children(node) -> list:
    found = node.children()
    return [found.apply(i) for i in range(found.size())]


def _kind(node) -> str:
    return node.getClass().getSimpleName()


def _column(node) -> str:
    """A column's name without its relation's."""
    parts = node.nameParts()
    return str(parts.apply(parts.size() - 1))


def _dataset(node) -> str:
    name = _column(node)
    if not name.startswith("supp_"):
        raise ValueError(f"{name} is not a support column")
    return name.removeprefix("supp_")


def _number(node) -> Fraction:
    return Fraction(str(node.toString()).rstrip("LDF"))


def _side(node):
    """A support (tuple of datasets) or a number."""
    kind = _kind(node)
    if kind == "UnresolvedAttribute":
        return (_dataset(node),)
    if kind == "UnresolvedFunction":
        if str(node.nameParts().apply(0)).lower() != "derived_support":
            raise ValueError(f"{node} cannot be compared")
        return tuple(_dataset(x) for x in _children(node))
    return _number(node)


def from_catalyst(node) -> Condition:
    kind = _kind(node)
    if kind in ("And", "Or"):
        return (And if kind == "And" else Or)(tuple(from_catalyst(x) for x in _children(node)))
    if kind == "Not":
        return Not(from_catalyst(_children(node)[0]))
    if kind in _NODES:
        left, right = (_side(x) for x in _children(node))
        if isinstance(left, tuple):
            return Compare(left, _NODES[kind], right)
        return Compare(right, _MIRROR[_NODES[kind]], left)
    if kind == "UnresolvedFunction":
        name, args = str(node.nameParts().apply(0)).lower(), _children(node)
        if name in ("increasing", "decreasing"):
            return Trend(tuple(_dataset(x) for x in args), name == "increasing")
        if name == "at_least":
            return AtLeast(">=", int(_number(args[0])), _number(args[1]), tuple(_dataset(x) for x in args[2:]))
        if name == "between":
            value, low, high = args
            return And((Compare(_side(value), ">=", _number(low)), Compare(_side(value), "<=", _number(high))))
    if kind == "Between":
        value, low, high = _children(node)
        return And((Compare(_side(value), ">=", _number(low)), Compare(_side(value), "<=", _number(high))))
    if kind == "In":
        value, *among = _children(node)
        return Or(tuple(Compare(_side(value), "=", _number(x)) for x in among))
    raise ValueError(f"{kind} has no meaning over supports")


def _parse(spark, sql: str):
    return spark._jsparkSession.sessionState().sqlParser().parsePlan(sql)


def _filter_of(plan):
    """The topmost WHERE below the select list, grouping, HAVING, order and limit."""
    while _kind(plan) != "Filter":
        below = _children(plan)
        if not below:
            raise ValueError("the query has no WHERE")
        plan = below[0]
    return plan


def _without_filter(spark, plan):
    """The plan with that WHERE left out, as its rows have been selected already."""
    if _kind(plan) == "Filter":
        return plan.child()
    first, *others = _children(plan)
    return plan.withNewChildren(spark._jvm.org.apache.spark.api.python.PythonUtils.toSeq([_without_filter(spark, first), *others]))


def read_query(spark, sql: str) -> Condition:
    """The condition of a SELECT over itemset_wide."""
    return from_catalyst(_filter_of(_parse(spark, sql)).condition())


def _long_question(plan, known: list[str]) -> tuple[int, Fraction, list[str], str]:
    """k, threshold, datasets and comparison of a question over itemset_long."""
    threshold, names, parts = None, list(known), [_filter_of(plan).condition()]
    while parts:
        node = parts.pop()
        kind = _kind(node)
        if kind == "And":
            parts += _children(node)
        elif kind == "GreaterThanOrEqual" and _kind(_children(node)[0]) == "UnresolvedAttribute" and _column(_children(node)[0]) == "supp" and threshold is None:
            threshold = _number(_children(node)[1])
        elif kind in ("In", "EqualTo") and _kind(_children(node)[0]) == "UnresolvedAttribute" and _column(_children(node)[0]) == "dataset":
            among = {str(x.value()) for x in _children(node)[1:]}
            names = [d for d in names if d in among]
        else:
            raise ValueError(f"{node} has no meaning over itemset_long")
    if threshold is None or not names:
        raise ValueError("a question over itemset_long needs supp >= a threshold and a known dataset")
    while _kind(plan) not in ("UnresolvedHaving", "Filter"):
        plan = _children(plan)[0]
    if _kind(plan) == "Filter":
        return 1, threshold, names, ">="
    having = plan.havingCondition()
    op = _NODES.get(_kind(having))
    count, least = _children(having) if op else (None, None)
    if op not in (">=", ">", "=") or _kind(count) != "UnresolvedFunction" or str(count.nameParts().apply(0)).lower() != "count":
        raise ValueError(f"{having} has no meaning over itemset_long")
    k = int(_number(least))
    return (k + 1, threshold, names, ">=") if op == ">" else (k, threshold, names, op)


def expand_functions(sql: str, sizes: dict[str, int]) -> str:
    """The same SQL with the engine's functions written out, for running on a finished slice."""

    def args(m) -> list[str]:
        return [x.strip() for x in m[2].split(",")]

    def one(m) -> str:
        name, names = m[1].lower(), args(m)
        if name == "derived_support":
            n = [sizes[x.removeprefix("supp_")] for x in names]
            return "((" + " + ".join(f"{x} * {k}" for x, k in zip(names, n, strict=True)) + f") / {sum(n)})"
        if name == "at_least":
            return "(" + " + ".join(f"int({x} >= {names[1]})" for x in names[2:]) + f" >= {names[0]})"
        return "(" + " AND ".join(f"{a} {'<' if name == 'increasing' else '>'} {b}" for a, b in zip(names, names[1:], strict=False)) + ")"

    return re.sub(r"\b(derived_support|increasing|decreasing|at_least)\s*\(([^()]*)\)", one, sql, flags=re.IGNORECASE)


def ask_sql(catalog: Catalog, sql: str, **how) -> DataFrame:
    """Answer a SELECT over itemset_wide or itemset_long; all but its WHERE applies as written."""
    spark = catalog.spark
    if re.search(r"\bitemset_long\b", sql, re.IGNORECASE):
        k, threshold, names, op = _long_question(_parse(spark, sql), sorted(catalog.sizes))
        ask_at_least(catalog, k, threshold, names, op, **how).createOrReplaceTempView("itemset_long")
    else:
        condition = read_query(spark, sql)
        named = sorted({d for d in re.findall(r"supp_(\w+)", sql) if d in catalog.sizes} | set(datasets_of(condition)))
        ask(catalog, condition, datasets=named, **how).createOrReplaceTempView("itemset_wide")
    # The slice holds exact answers; the written WHERE, in floating point, is replaced by what it selected.
    shown = _without_filter(spark, _parse(spark, expand_functions(sql, catalog.sizes)))
    return DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, shown), spark)
