"""Features from SQL text through Catalyst's own parser: one parse a template, literals joined back by expressions."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import COLUMNS

#: Which table a bare column belongs to.
OWNER = {c: t for t, cols in COLUMNS.items() for c in cols}
COMPARISONS = {"LessThan", "LessThanOrEqual", "GreaterThan", "GreaterThanOrEqual", "EqualTo", "In", "Like", "Between"}
FEATURES = "template string, kind string, tables array<string>, join_cols array<string>, pred_cols array<string>, reqd array<string>, gb array<string>, ob array<string>, target string, set_cols array<string>, has_query boolean"


def normalise_sql(sql: Column) -> Column:
    """A statement's template: literals masked, white space folded, lower case."""
    masked = F.regexp_replace(F.regexp_replace(sql, r"'[^']*'", "?"), r"(?<![A-Za-z_0-9#])\d+(\.\d+)?", "?")
    return F.lower(F.trim(F.regexp_replace(masked, r"\s+", " ")))


def _short(node: dict) -> str:
    return node["class"].rpartition(".")[2]


def _parts(text: str) -> list[str]:
    return [p.strip() for p in text.strip("[]").split(",")]


def _column(node: dict) -> str:
    name = _parts(node["nameParts"])
    return ".".join(name[-2:]) if len(name) > 1 else f"{OWNER.get(name[0], '')}.{name[0]}"


def _subtree(nodes: list[dict], at: int) -> tuple[list[dict], int]:
    """Nodes of the tree that starts at a position of a pre-order list, and the position behind it."""
    end = at + 1
    for _ in range(nodes[at]["num-children"]):
        end = _subtree(nodes, end)[1]
    return nodes[at:end], end


def _conjuncts(nodes: list[dict]) -> Iterator[list[dict]]:
    if _short(nodes[0]) == "And":
        left, end = _subtree(nodes, 1)
        yield from _conjuncts(left)
        yield from _conjuncts(nodes[end:])
    else:
        yield nodes


def _columns(nodes: list[dict]) -> list[str]:
    return [_column(n) for n in nodes if _short(n) == "UnresolvedAttribute"]


def features_of(plan: list[dict]) -> tuple:
    """A row of FEATURES but the template, from a parsed plan's node list. Blocks of a nested statement count as one."""
    kinds = {"UpdateTable": "UPDATE", "DeleteFromTable": "DELETE", "InsertIntoStatement": "INSERT", "MergeIntoTable": "MERGE"}
    kind = next((kinds[_short(n)] for n in plan if _short(n) in kinds), "SELECT")
    tables, joins, preds, used, gb, ob, target, sets = set(), set(), [], [], [], [], "", set()
    query = kind != "INSERT"
    for n in plan:
        name = _short(n)
        if name == "UnresolvedRelation":
            tables.add(_parts(n["multipartIdentifier"])[-1])
        elif name == "InsertIntoStatement":
            target = _parts(n["table"][0]["multipartIdentifier"])[-1]
            tables.add(target)
        elif name in ("Project", "Aggregate"):
            query = True
            for e in n.get("projectList" if name == "Project" else "aggregateExpressions", []):
                used += _columns(e)
            for e in n.get("groupingExpressions", []):
                gb += [c for c in _columns(e) if c not in gb]
        elif name == "Sort":
            for e in n["order"]:
                down = e[0]["direction"]["object"].endswith("Descending$")
                ob += [c + (" DESC" if down else "") for c in _columns(e)]
        if name == "UpdateTable":
            for a in n["assignments"]:
                sets.add(_column(a[1]).rpartition(".")[2])
        if n.get("condition"):
            for c in _conjuncts(n["condition"]):
                cols = list(dict.fromkeys(_columns(c)))
                if _short(c[0]) == "EqualTo" and len(cols) == 2 and len(c) == 3:
                    joins.update(cols)
                elif cols:
                    preds += [x for x in cols if x not in preds]
    if kind in ("UPDATE", "DELETE"):
        target = next(iter(sorted(tables)), "")
    known = set(gb) | set(preds) | joins | {o.removesuffix(" DESC") for o in ob}
    return kind, sorted(tables), sorted(joins), sorted(preds), sorted({c for c in used if c not in known}), sorted(gb), ob, target, sorted(sets), query


def parse_templates(spark: SparkSession, examples: DataFrame) -> DataFrame:
    """FEATURES of rows (template, sql), one example a template. The texts come to the driver: their number is that of
    templates, not of statements. Texts that don't parse are of kind INVALID."""
    parser = spark._jsparkSession.sessionState().sqlParser()
    rows = []
    for template, sql in examples.select("template", "sql").collect():
        try:
            rows.append((template, *features_of(json.loads(parser.parsePlan(sql).toJSON()))))
        except Exception as e:  # the parser's error, through the gateway
            if "ParseException" not in str(e) and "PARSE_" not in str(e):
                raise
            rows.append((template, "INVALID", [], [], [], [], [], [], "", [], False))
    return spark.createDataFrame(rows, FEATURES)


def extract_features(log: DataFrame) -> DataFrame:
    """``stmt_id``, ``sql`` and FEATURES of a log (stmt_id, sql); statements of one template share one parse."""
    t = log.withColumn("template", normalise_sql(F.col("sql")))
    examples = t.groupBy("template").agg(F.min("sql").alias("sql"))
    return t.select("stmt_id", "sql", "template").join(F.broadcast(parse_templates(log.sparkSession, examples)), "template")


def template_weights(log: DataFrame) -> DataFrame:
    """``template``, ``weight``: how often each was logged."""
    return log.groupBy(normalise_sql(F.col("sql")).alias("template")).agg(F.count("*").cast("double").alias("weight"))
