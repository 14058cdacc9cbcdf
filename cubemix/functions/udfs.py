"""User-defined functions, each beside built-in forms: Arrow scalar, grouped aggregate, table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


def cell_prob(model):
    """Arrow scalar function of the code columns: the modelled chance of a cell."""

    @F.pandas_udf(DoubleType())
    def prob(*codes: pd.Series) -> pd.Series:
        return pd.Series(model.at(np.column_stack([c.to_numpy() for c in codes])))

    return prob


@F.pandas_udf(DoubleType())
def g2(n: pd.Series, e: pd.Series) -> float:
    """Grouped aggregate: deviance of counts against expectations (the built-in twin adds up partially)."""
    on = n > 0
    return float(2 * (n[on] * np.log(n[on] / e[on])).sum())


@F.pandas_udf(DoubleType())
def loglik(n: pd.Series, s: pd.Series) -> float:
    on = n > 0
    return float((n[on] * np.log(s[on])).sum())


@F.udtf(returnType="comp int, dim int, code int, p double")
class ActiveMembers:
    """Rows of a stored model above a threshold: from its JSON text."""

    def eval(self, text: str, eps: float):
        from cubemix.sources.datasource import from_json

        model = from_json(text)
        for d, f in enumerate(model.factors):
            for code, m in zip(*np.nonzero(f > eps)):
                yield int(m), d, int(code), float(f[code, m])
