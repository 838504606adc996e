"""User functions, one of each kind, each equal to a built-in form."""
from __future__ import annotations

import sys

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from ..sources.fixtures import CLASSES

# Travel by value, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

_WORDS = [w for _, _, ws in CLASSES.values() for w in ws]


@pandas_udf(T.LongType())
def keyword_score(text: pd.Series) -> pd.Series:
    """Number of class keywords in a text."""
    low = text.fillna("").str.lower()
    return sum((low.str.contains(w, regex=False).astype("int64") for w in _WORDS), pd.Series(0, index=low.index)).astype("int64")


@pandas_udf(T.StringType())
def sorted_union(ann: pd.Series) -> str:
    """Annotations of a group, each once, sorted and joined. For groups of bounded size."""
    return "|".join(sorted(set(ann.dropna())))


@udtf(returnType="pair: string")
class CandidatePairs:
    """The two-member subsets of an item set."""

    def eval(self, items):
        for i, x in enumerate(items):
            for y in items[i + 1 :]:
                yield (f"{x}&{y}",)


def register_sql(spark) -> None:
    """``item_key(column, value)`` in SQL, inlined by the optimizer."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION item_key(c STRING, v STRING) RETURNS STRING RETURN c || ':' || v")
