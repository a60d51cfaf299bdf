"""The scalar functions for SQL users: temporary functions that Catalyst inlines, no Python at run time."""

from __future__ import annotations

from pyspark.sql import SparkSession

_HASH = "cast(conv(substr(md5(concat_ws(':', cast(seed as string), cast(lo as string), cast(hi as string))), 1, 15), 16, 10) as bigint)"
FUNCTIONS = {
    "edge_rank": f"(seed int, lo bigint, hi bigint) returns bigint return {_HASH}",
    "edge_bucket": f"(k int, seed int, lo bigint, hi bigint) returns int return cast(pmod({_HASH}, k) as int)",
    "level_of": "(r bigint, shift int) returns int return 60 + shift - case when r = 0 then 0 else length(bin(r)) end",
    "gamma_3": "(c double, n double) returns double return c * (c - 1) * (c - 2) / (n * (n - 1) * (n - 2))",
    "beta_3": "(k double, n double) returns double return k * (k - 1) * (k - 2) / (n * (n - 1) * (n - 2)) "
    "* (1 - 3 * exp(n * log1p(-1 / k)) + 3 * exp(n * log1p(-2 / k)) - exp(n * log1p(-3 / k)))",
    "classify_triangle": "(ab int, ac int, bc int) returns int return case "
    "when int(ab = 3) + int(ac = 3) + int(bc = 3) = 3 then 7 when int(ab = 3) + int(ac = 3) + int(bc = 3) = 2 then 6 "
    "when ab = 3 then case when ac = 2 and bc = 2 then 3 when ac = 1 and bc = 1 then 5 else 4 end "
    "when ac = 3 then case when ab = 2 and bc = 1 then 3 when ab = 1 and bc = 2 then 5 else 4 end "
    "when bc = 3 then case when ab = 1 and ac = 1 then 3 when ab = 2 and ac = 2 then 5 else 4 end "
    "when ab = bc and ab <> ac then 1 else 2 end",
}


def register(spark: SparkSession) -> None:
    """Create the functions in the session, anew if they are there."""
    for name, body in FUNCTIONS.items():
        spark.sql(f"create or replace temporary function {name}{body}")
