"""Functions for expressions and for SQL: liveness, ticks, durations, term kinds, tables of live ticks."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udf, udtf

_DURATION = r"^P(?:(\d+)D)?(?:T(?:(\d+)H)?(?:(\d+)M)?(?:(\d+)S)?)?$"


def is_live(expires: str | Column, now: int) -> Column:
    return (F.col(expires) if isinstance(expires, str) else expires) >= F.lit(now)


def duration_seconds(text: str | Column) -> Column:
    """Seconds of an ISO duration (days to seconds), built in; null if it is none."""
    part = lambda i, unit: F.coalesce(F.try_to_number(F.regexp_extract(text, _DURATION, i), F.lit("999999999")).cast("long"), F.lit(0)) * unit
    total = part(1, 86400) + part(2, 3600) + part(3, 60) + part(4, 1)
    return F.when(F.col(text).rlike(_DURATION) if isinstance(text, str) else text.rlike(_DURATION), total)


def _parse(values: pd.Series) -> pd.Series:
    def one(v):
        m = re.match(_DURATION, v) if isinstance(v, str) else None
        return None if not m else sum(int(g or 0) * u for g, u in zip(m.groups(), (86400, 3600, 60, 1)))

    return values.map(one).astype("Int64")


def _kind(node):
    return re.match(r"[A-Z]*", node)[0] if node else None


def _best(values: pd.Series) -> int:
    return int(values.max())


class LiveTicks:
    def eval(self, tick: int, reach: int):
        for t in range(tick, tick + reach + 1):
            yield (t,)


def register(spark: SparkSession) -> dict:
    """Registers is_live, parse_duration, term_kind, best_tag, live_ticks for SQL; returns the Python handles."""
    made = {
        "parse_duration": pandas_udf("bigint")(_typed(_parse)),
        "term_kind": udf(_kind, "string"),
        "live_ticks": udtf(LiveTicks, returnType="live bigint"),
    }
    spark.udf.register("parse_duration", made["parse_duration"])
    spark.udf.register("term_kind", made["term_kind"])
    spark.udtf.register("live_ticks", made["live_ticks"])
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_live(expires BIGINT, now BIGINT) RETURNS BOOLEAN RETURN expires >= now")
    return made


def _typed(f):
    def parse(values: pd.Series) -> pd.Series:
        return f(values)

    return parse


def best_tag(df: DataFrame, keys: list[str]) -> DataFrame:
    """Grouped pandas aggregate; the built-in max is what the methods use."""

    def best(values: pd.Series) -> int:
        return int(values.max())

    return df.groupBy(*keys).agg(pandas_udf("bigint")(best)("expires").alias("expires"))


def small_closure(edges: DataFrame, group: str) -> DataFrame:
    """Transitive pairs inside each independent group (one tree, one conversation): no iteration over the cluster."""

    def close(pdf: pd.DataFrame) -> pd.DataFrame:
        up = {}
        for s, o in zip(pdf["s"], pdf["o"]):
            up.setdefault(s, set()).add(o)
        rows = []
        for s in up:
            seen, todo = set(), list(up[s])
            while todo:
                o = todo.pop()
                if o not in seen:
                    seen.add(o)
                    todo += up.get(o, ())
            rows += [(pdf[group].iloc[0], s, o) for o in seen]
        return pd.DataFrame(rows, columns=[group, "s", "o"])

    return edges.groupBy(group).applyInPandas(close, f"{group} bigint, s string, o string")
