"""The few functions that built-in expressions can't give; Arrow batches, never a call for each row from the JVM."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakecatalog.operators.profile import render_html
from lakecatalog.search.query import parse_query


def html_pages():
    """A scalar pandas UDF over a struct of profile fields."""

    @F.pandas_udf("string")
    def pages(rows: pd.DataFrame) -> pd.Series:
        return pd.Series([render_html(r) for r in rows.to_dict("records")])

    return pages


def trimmed_mean():
    """A grouped-aggregate pandas UDF: the mean without the least and the greatest value. Its group must fit a task, so
    it is for metrics by version, not for rows."""

    @F.pandas_udf("double")
    def mean(v: pd.Series) -> float:
        return float(v.sort_values().iloc[1:-1].mean()) if len(v) > 2 else float(v.mean())

    return mean


def query_atoms():
    """A table function: the atoms of a query text as rows, for SQL users."""

    @F.udtf(returnType="position int, section string, token string, negated boolean")
    class Atoms:
        def eval(self, text: str):
            for i, atom in enumerate(parse_query(text or "")):
                for name, parts in atom.options:
                    yield i, name, "/".join(parts), atom.negated

    return Atoms


def largest_by_group(df: DataFrame, by: str, value: str) -> DataFrame:
    """An Arrow group function: each group's rows at its greatest value, ties included."""
    import pyarrow.compute as pc

    def top(table: pa.Table) -> pa.Table:
        return table.filter(pc.equal(table[value], pc.max(table[value])))

    return df.groupBy(by).applyInArrow(top, df.schema)
