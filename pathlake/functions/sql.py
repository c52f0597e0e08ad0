"""What SQL users get: plans as a table function, path functions, and an error measure as an aggregate."""

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType="position int, id string")
class ExpandPath:
    """select * from expand_path('C:1>C:5>O:7')"""

    def eval(self, path: str):
        for k, node in enumerate((path or "").split(">") if path else [], 1):
            yield k, node


@udtf(returnType="path int, position int, kind string, test string")
class ExplainQuery:
    """select * from explain_query('(Customer)-[Placed]->(Order)'): the tests of a query in order."""

    def eval(self, text: str):
        from pathlake.lang.parser import parse

        for n, path in enumerate(parse(text).paths, 1):
            for k, node in enumerate(path.nodes, 1):
                yield n, k, "node", str(node)
                if k <= len(path.links):
                    yield n, k, type(path.links[k - 1]).__name__.lower(), str(path.links[k - 1])


def mean_q_error(estimate: pd.Series, actual: pd.Series) -> float:
    a, b = estimate.clip(lower=1.0), actual.clip(lower=1.0)
    return float(pd.concat([a / b, b / a], axis=1).max(axis=1).mean())


def mean_q_error_native(estimate: str, actual: str):
    """The same without Python."""
    a, b = F.greatest(F.col(estimate), F.lit(1.0)), F.greatest(F.col(actual), F.lit(1.0))
    return F.avg(F.greatest(a / b, b / a))


def register(spark: SparkSession) -> None:
    spark.udtf.register("expand_path", ExpandPath)
    spark.udtf.register("explain_query", ExplainQuery)
    spark.udf.register("mean_q_error", pandas_udf(mean_q_error, "double"))
