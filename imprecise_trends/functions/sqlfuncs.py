"""SQL scalar functions of a session."""

from __future__ import annotations

from pyspark.sql import SparkSession

# Fixed forms: one-sided Chebyshev bounds and the update coefficients.
FUNCTIONS = {
    "slope_upper(e DOUBLE, v DOUBLE, tau DOUBLE)": "CASE WHEN e >= tau THEN 1D WHEN v = 0 THEN 0D ELSE v / (v + (tau - e) * (tau - e)) END",
    "slope_lower(e DOUBLE, v DOUBLE, tau DOUBLE)": "CASE WHEN e < tau THEN 0D WHEN v = 0 THEN 1D ELSE (e - tau) * (e - tau) / (v + (e - tau) * (e - tau)) END",
    "inside_slope(t BIGINT, k BIGINT)": "CASE WHEN t = 1 THEN 0D ELSE 6D * (2 * k - t - 1) / nullif(t * t * t - t, 0) END",
}


def register(spark: SparkSession) -> None:
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS DOUBLE RETURN {body}")
