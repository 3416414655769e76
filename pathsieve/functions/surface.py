"""SQL and column surface: a predicate for one path, a table function for a profile set, scalar repair."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

from pathsieve.index.build import StepIndex
from pathsieve.match.events import Engine, as_documents, index_parts
from pathsieve.paths.parse import parse, show
from pathsieve.session import ship
from pathsieve.shred.markup import repair


def path_match(body: str, path: str) -> Column:
    """True where a well-formed document satisfies one literal path (evaluated in the JVM)."""
    ast = parse(path)
    shown = show(ast)
    shown = shown if shown.startswith("/") else "//" + shown
    return F.expr(f"xpath_boolean({body}, '{shown}')")


@F.pandas_udf(IntegerType())
def _element_count(body: pd.Series) -> pd.Series:
    return body.map(lambda x: len(repair(x)))


def element_count(body: str) -> Column:
    """Elements of a possibly ill-formed page."""
    ship(SparkSession.getActiveSession())
    return _element_count(body)


def documents(nodes: DataFrame) -> DataFrame:
    """doc_id, nodes_json: what the table function takes."""
    return as_documents(nodes).select("doc_id", F.to_json("nodes").alias("nodes_json"))


_SETS: dict[str, dict] = {}


def register(spark: SparkSession, name: str, index: StepIndex, screen: bool = True) -> None:
    """Make a profile set known to ``sieve(doc_id, nodes_json, name)``."""
    from pyspark.sql.functions import udtf

    ship(spark)
    _SETS[name] = index_parts(index)
    sent = spark.sparkContext.broadcast(dict(_SETS))

    class Sieve:
        def __init__(self):
            self.engines = {}

        def eval(self, doc_id: int, nodes_json: str, profiles: str):
            if profiles not in self.engines:
                self.engines[profiles] = Engine(sent.value[profiles], screen, "contextual")
            doc = [(x["pre"], x["fin"], x["level"], x["tag"], {a["key"]: a["value"] for a in x.get("attrs") or ()}, x.get("text")) for x in json.loads(nodes_json)]
            for q in sorted(self.engines[profiles].run(doc)[0]):
                yield (q,)

    spark.udtf.register("sieve", udtf(Sieve, returnType="query_id: bigint"))
