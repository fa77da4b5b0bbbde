"""The functions under SQL names. They are SQL expressions, which the analyzer inlines; no Python runs per row."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

DEFINITIONS = {
    "damped": "(x DOUBLE) RETURNS DOUBLE RETURN ln(1 + x)",
    "eccentricity": "(m1 DOUBLE, m2 DOUBLE, s DOUBLE) RETURNS DOUBLE RETURN CASE WHEN s > 0 THEN (m1 - m2) / s ELSE 0D END",
    "name_type": """(q STRING, n STRING) RETURNS INT RETURN CASE WHEN lower(trim(q)) = lower(trim(n)) THEN 0
        WHEN size(filter(split(lower(trim(q)), ' '), w -> w != '')) > 0 AND forall(filter(split(lower(trim(q)), ' '), w -> w != ''), w -> contains(lower(n), w)) THEN 1
        WHEN exists(filter(split(lower(trim(q)), ' '), w -> w != ''), w -> contains(lower(n), w)) THEN 2 ELSE 3 END""",
    "id_type": """(q STRING, h STRING) RETURNS INT RETURN CASE WHEN replace(lower(trim(q)), ' ', '') = lower(trim(h)) THEN 0
        WHEN size(filter(split(lower(trim(q)), ' '), w -> w != '')) > 0 AND forall(filter(split(lower(trim(q)), ' '), w -> w != ''), w -> contains(lower(h), w)) THEN 1
        WHEN exists(filter(split(lower(trim(q)), ' '), w -> w != ''), w -> contains(lower(h), w)) THEN 2 ELSE 3 END""",
}


def register_sql_functions(spark: SparkSession) -> list[str]:
    for name, body in DEFINITIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    return list(DEFINITIONS)


def share(hits: Column, total: Column) -> Column:
    """hits / total, 0 where the total is 0."""
    return F.when(total > 0, hits / total).otherwise(F.lit(0.0))


def ml_precision(returned: Column, right: Column) -> Column:
    return share(F.count_if(returned & right).cast("double"), F.count_if(returned))


def ml_recall(returned: Column, right: Column, nonempty: Column) -> Column:
    return share(F.count_if(returned & right).cast("double"), F.count_if(nonempty))


def name_grams_table(spark: SparkSession) -> None:
    """A table function ``name_grams(name, k)`` for users; the engine itself explodes built-in expressions."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="gram string")
    class NameGrams:
        def eval(self, name: str, k: int):
            if name and k and k > 0:
                for gram in dict.fromkeys(name[i : i + k] for i in range(len(name) - k + 1)):
                    yield (gram,)

    spark.udtf.register("name_grams", NameGrams)


def right_share(df: DataFrame, column: str) -> float:
    """A grouped-aggregate pandas UDF, as a cross-check of the built-in measure."""
    @F.pandas_udf("double")
    def mean(v: pd.Series) -> float:
        return float(v.mean()) if len(v) else 0.0

    return df.agg(mean(F.col(column).cast("double")).alias("m")).first()["m"] or 0.0
