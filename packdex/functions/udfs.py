"""Functions over payloads for SQL users: a packer over Arrow batches, an aggregate for whole entries, a decoding table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from packdex.functions import payloads as P


def pack_gamma():
    """A function of an array of gaps that gives their payload in gamma; a null array gives null."""
    def packed(gaps: pd.Series) -> pd.Series:
        sizes = [0 if g is None else len(g) for g in gaps]
        flat = np.concatenate([np.asarray(g, np.int64) for g in gaps if g is not None and len(g)] or [np.empty(0, np.int64)])
        found, _ = P.pack(flat, sizes, "gamma")
        return pd.Series([None if g is None else x for g, x in zip(gaps, found)])

    packed.__annotations__ = {"gaps": pd.Series, "return": pd.Series}
    return F.pandas_udf(packed, "binary")


def entry_of(postings: pa.Table) -> pa.Table:
    """One row (term, n_post, payload) of all postings (term, rec) of a term, in any order."""
    rec = np.sort(postings.column("rec").to_numpy())
    payload, _ = P.pack(np.diff(rec, prepend=0), [len(rec)], "gamma")
    return pa.table({"term": postings.column("term").slice(0, 1), "n_post": pa.array([len(rec)], pa.int64()), "payload": pa.array(payload, pa.binary())})


@udtf(returnType="rec bigint")
class DecodeGamma:
    """The record numbers of a payload in gamma, a row each."""

    def eval(self, payload: bytes, n_post: int):
        if payload is not None:
            for rec in np.cumsum(P.unpack([bytes(payload)], [n_post], "gamma")).tolist():
                yield (rec,)
