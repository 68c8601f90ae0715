"""Python functions for Spark SQL, where built-in ones don't reach."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from .coins import coin_py


def coin_udf(seed: int, purpose: str):
    """Tosses per node as a pandas function."""

    @pandas_udf("long")
    def toss(nodes: pd.Series) -> pd.Series:
        return nodes.map(lambda n: coin_py(seed, purpose, node=n))

    return toss


def reservoir(dst: str, mult: str, s: int = 8, seed: int = 1):
    """s draws with replacement from a group's weighted rows, as a pandas aggregate."""

    @pandas_udf("array<long>")
    def sample(d: pd.Series, m: pd.Series) -> list:
        order = d.sort_values().index
        d, upto = d.loc[order].tolist(), m.loc[order].cumsum().tolist()
        out = []
        for k in range(s):
            u = coin_py(seed, "draw", node=d[0], ordinal=k) % upto[-1]
            out.append(next(x for x, c in zip(d, upto) if u < c))
        return out

    return sample(F.col(dst), F.col(mult))


@udtf(returnType="step bigint, node bigint")
class Chain:
    """Steps of the chain node -> node + stride modulo n."""

    def eval(self, start: int, l: int, stride: int, n: int):
        node = start
        for step in range(l + 1):
            yield step, node
            node = (node + stride) % n


@udtf(returnType="l bigint, passes double")
class Cost:
    """Pass bill of one walk of length l."""

    def eval(self, l: int, alpha: float):
        yield l, 3 * (l / float(alpha)) ** 0.5


def register_udtfs(spark) -> None:
    spark.udtf.register("sw_chain", Chain)
    spark.udtf.register("sw_cost", Cost)
