"""Consensus over the structures that every candidate supporting cuboid gives."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators import kmeans as K


def consensus(members: DataFrame, keys: list[str], k: int) -> DataFrame:
    """members (keys, parent, rid, cid) -> keys, rid, cid.

    Records with the same labels under all parents form a block; blocks are clustered on their label indicators, weighted
    by size, so that the work follows the number of different label vectors and not the number of records.
    """
    vector = members.groupBy(*keys, "rid").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("parent", "cid"))), lambda s: F.concat_ws(":", s["parent"].cast("string"), s["cid"].cast("string"))), ",").alias("labels"))
    blocks = vector.groupBy(*keys, "labels").agg(F.count(F.lit(1)).alias("n"))
    kinds = ", ".join(f"`{c}` {members.schema[c].dataType.simpleString()}" for c in keys)

    def kernel(frame: pd.DataFrame) -> pd.DataFrame:
        out = []
        for key, at in K.cells_in(frame, keys):
            cell = frame.iloc[at].sort_values(["n", "labels"], ascending=[False, True])
            parts = [s.split(",") for s in cell["labels"]]
            names = {v: i for i, v in enumerate(sorted({x for p in parts for x in p}))}
            x = np.zeros((len(cell), len(names)))
            for i, p in enumerate(parts):
                x[i, [names[v] for v in p]] = 1000
            label = K.lloyd(x, np.arange(len(x)), k, weight=cell["n"].to_numpy(np.float64))[1] if len(x) > k else np.arange(len(x))
            out.append(pd.DataFrame({**dict(zip(keys, key, strict=True)), "labels": cell["labels"].to_numpy(), "cid": label.astype(np.int32)}))
        return pd.concat(out, ignore_index=True)

    named = K._bucketed(blocks, keys, K.buckets_of(blocks)).groupBy("__bucket").applyInPandas(kernel, f"{kinds}, labels string, cid int")
    return vector.join(named, [*keys, "labels"]).select(*keys, "rid", "cid")
