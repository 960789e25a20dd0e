"""Small queries over the numpy kernels."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnscope.functions import kernels


def edge_crossings(uobj: DataFrame) -> DataFrame:
    """Per object: meets of its edges found by angles and by conics, and the largest difference (radians)."""
    others = F.broadcast(uobj.agg(F.collect_list(F.struct("oid", "cx", "cy", "r")).alias("all")))

    def run(batches):
        for b in batches:
            rows = []
            for oid, x, y, r, everyone in zip(b["oid"], b["cx"], b["cy"], b["r"], b["all"]):
                o = np.array([[e["cx"], e["cy"], e["r"]] for e in everyone if e["oid"] != oid], float).reshape(-1, 3)
                t = kernels.polar((x, y, r), o)[0]
                n = far = 0
                for i in range(len(t)):
                    for j in range(i):
                        a = np.sort(kernels.polar_meet(t[i], t[j]))
                        a = a[kernels.heights(t[[i]], a)[0] > 1e-12]
                        c = kernels.pencil_meet(t[i], t[j])
                        n += len(a)
                        if len(a) == len(c) and len(a):
                            far = max(far, float(np.abs(a - c).max()))
                        elif len(a) != len(c):
                            far = 9.0
                rows.append((oid, n, far))
            yield pd.DataFrame(rows, columns=["oid", "meets", "difference"])

    return uobj.join(others, how="cross").mapInPandas(run, "oid long, meets int, difference double")
