"""SQL surface of samples and searches: a table function for reverse samples, views for what searches find.

A table function runs inside a query and can't launch jobs, so a search is run first and its result becomes a view.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from fairseed.operators.rr import Arrays
from fairseed.plans.search import Problem, Result, Settings, saturation_search


def register(spark: SparkSession, arrays: Arrays, seed: int = 42, name: str = "rr_sets") -> None:
    """``rr_sets(lo, hi, stream)``: members (i, lens_id, comm_id, node_id) of the samples lo..hi-1 of a stream."""
    shared = spark.sparkContext.broadcast(arrays)

    class Sets:
        def eval(self, lo: int, hi: int, stream: int) -> Iterator[tuple]:
            a = shared.value
            j = len(a.size)
            for at in range(lo, hi, 64):
                i = np.arange(at, min(hi, at + 64))
                s, v, _ = a.sample(i, seed, stream)
                yield from zip(i[s // j].tolist(), a.lens[s % j].tolist(), a.comm[s % j].tolist(), a.csr.ids[v].tolist(), strict=True)

    spark.udtf.register(name, udtf(Sets, returnType="i bigint, lens_id int, comm_id bigint, node_id bigint"))


def register_search(spark: SparkSession, p: Problem, s: Settings, view: str = "robust_seeds") -> Result:
    """Run the search and put its seeds into a view (rank, node_id, certified, rho_lo); those of the last round if it accepted none."""
    r = saturation_search(p, s)
    rows = [(k + 1, int(v), r.certified, float(r.rho_lo)) for k, v in enumerate(r.seeds or r.uncertified)]
    spark.createDataFrame(rows, "rank int, node_id bigint, certified boolean, rho_lo double").createOrReplaceTempView(view)
    return r
