"""SQL functions for window ids, as expressions that the optimizer inlines: no Python in the plan."""

from __future__ import annotations

from pyspark.sql import SparkSession

DEFINITIONS = {
    "wid_lo(x BIGINT, s BIGINT)": "(x - pmod(x, s)) div s",
    "wid_hi(x BIGINT, r BIGINT, s BIGINT)": "(x + r - pmod(x + r, s)) div s - 1",
    "extent_start(w BIGINT, r BIGINT, s BIGINT)": "greatest(0, (w + 1) * s - r)",
    "extent_end(w BIGINT, s BIGINT)": "(w + 1) * s",
    "pane_of(x BIGINT, g BIGINT)": "(x - pmod(x, g)) div g",
}


def register(spark: SparkSession) -> None:
    for head, body in DEFINITIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS BIGINT RETURN {body}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION window_ids(x BIGINT, r BIGINT, s BIGINT) RETURNS TABLE (wid BIGINT) RETURN SELECT explode(sequence((x - pmod(x, s)) div s, (x + r - pmod(x + r, s)) div s - 1)) AS wid")


def register_table_function(spark: SparkSession, name: str = "window_ids_py") -> None:
    """The same ids as a Python table function, for engines without SQL table functions."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="wid: bigint")
    class WindowIds:
        def eval(self, x: int, r: int, s: int):
            for w in range(x // s, (x + r) // s):
                yield (w,)

    spark.udtf.register(name, WindowIds)
