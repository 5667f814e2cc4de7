"""Arrow functions for what built-in functions can't say in one expression; each has a plain form to be checked against."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def entropy_of():
    """Aggregate: Shannon entropy in bits of the values of a group. The SQL form is measures.entropy(), which also combines
    before the shuffle; this one is for small groups."""

    @F.pandas_udf("double")
    def entropy(v: pd.Series) -> float:
        p = v.value_counts(normalize=True).to_numpy()
        return float(round(-(p * np.log2(p)).sum(), 6))

    return entropy


def compare_in_bins(joined: DataFrame, match: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> DataFrame:
    """Vectorised comparison inside joined bins: joined has a row (dup, sbin_a, sbin_b, left, right) for each bin pair, left
    and right being arrays of (rid, rec) of at most sigma entries, so a row's work is bounded. match takes the records of
    all pairs of a bin pair."""

    def run(batches):
        for pdf in batches:
            out = []
            for left, right in zip(pdf["left"], pdf["right"], strict=True):
                if len(left) and len(right):
                    ra, rb = (np.array([x["rid"] for x in s]) for s in (left, right))
                    ta, tb = (np.array([x["rec"] for x in s], object) for s in (left, right))
                    hit = match(np.repeat(ta, len(tb)), np.tile(tb, len(ta)))
                    out.append(pd.DataFrame({"rid_a": np.repeat(ra, len(rb))[hit], "rid_b": np.tile(rb, len(ra))[hit]}))
            yield pd.concat(out) if out else pd.DataFrame({"rid_a": np.zeros(0, np.int64), "rid_b": np.zeros(0, np.int64)})

    return joined.select("left", "right").mapInPandas(run, "rid_a long, rid_b long")


def filled_bins(slots: DataFrame, party: DataFrame) -> DataFrame:
    """(dup, sbin, records): the real records of each smoothed bin, at most sigma of them."""
    return slots.join(party.select("rid", "rec"), "rid").groupBy("dup", "sbin").agg(F.collect_list(F.struct("rid", "rec")).alias("records"))
