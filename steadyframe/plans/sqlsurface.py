"""A thin SQL surface: statements whose every node has a steady form."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.aggregate import group_agg
from ..operators.filters import select_rows
from ..operators.join import join_fk, join_many
from ..operators.layout import SteadyTable, load

_JOIN = re.compile(r"SELECT \* FROM (\w+) (FOREIGN )?JOIN (\w+) USING \(([\w, ]+)\)", re.I)
_WHERE = re.compile(r"SELECT \* FROM (\w+) WHERE (.+)", re.I | re.S)
_GROUP = re.compile(r"SELECT ([\w, ]+), (sum|count|min|max|avg)\((\w+|\*)\) AS (\w+) FROM (\w+) GROUP BY ([\w, ]+)", re.I)


class SteadySession:
    """Named steady tables and statements over them: join, foreign-key join, filter, group-by. Anything else is refused, not run plainly."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.tables = spark, {}

    def register(self, name: str, df: DataFrame | SteadyTable) -> None:
        self.tables[name.lower()] = df if isinstance(df, SteadyTable) else load(df)

    def _get(self, name: str) -> SteadyTable:
        if name.lower() not in self.tables:
            raise KeyError(f"no such table: {name}")
        return self.tables[name.lower()]

    def steady(self, text: str) -> SteadyTable:
        text = " ".join(text.split()).rstrip(";")
        if m := _JOIN.fullmatch(text):
            keys = [k.strip() for k in m[4].split(",")]
            # ``a FOREIGN JOIN b``: each row of a matches one of b, its primary.
            return join_fk(self._get(m[3]), self._get(m[1]), keys) if m[2] else join_many(self._get(m[1]), self._get(m[3]), keys)
        if m := _GROUP.fullmatch(text):
            by = [k.strip() for k in m[6].split(",")]
            if [k.strip() for k in m[1].split(",")] != by:
                raise ValueError("selected columns must be the grouping keys")
            return group_agg(self._get(m[5]), by, {m[4]: (m[2].lower(), None if m[3] == "*" else m[3])})
        if m := _WHERE.fullmatch(text):
            return select_rows(self._get(m[1]), F.expr(m[2]))
        raise ValueError("this statement has no steady form")

    def sql(self, text: str) -> DataFrame:
        return self.steady(text).rows()
