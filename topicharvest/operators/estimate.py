"""Precision and recall of a classifier estimated from its own training result, and the exact leave-one-out figures."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .svm import BIAS, solve_dual

c = F.col


def xi_alpha(duals: DataFrame, meta: DataFrame) -> DataFrame:
    """topic, space, n_pos, n_neg, d_pos, d_neg, err, rec, prec, f1: an example is at risk iff 2 alpha R^2 + xi >= 1."""
    r = duals.join(F.broadcast(meta.select("topic", "space", "r2")), ["topic", "space"])
    risk = F.round(2 * c("alpha") * c("r2") + c("xi"), 9) >= 1
    s = r.groupBy("topic", "space").agg(F.count_if(c("y") == 1).alias("n_pos"), F.count_if(c("y") == -1).alias("n_neg"), F.count_if(risk & (c("y") == 1)).alias("d_pos"), F.count_if(risk & (c("y") == -1)).alias("d_neg"))
    good = c("n_pos") - c("d_pos")
    ratio = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    s = s.withColumns({"err": (c("d_pos") + c("d_neg")) / (c("n_pos") + c("n_neg")), "rec": ratio(good, c("n_pos")), "prec": ratio(good, good + c("d_neg"))})
    return s.withColumn("f1", ratio(2 * c("prec") * c("rec"), c("prec") + c("rec")))


def best_space(estimates: DataFrame) -> DataFrame:
    """The one space of each topic with the best estimated precision (the first by name of equals)."""
    return estimates.groupBy("topic").agg(F.min_by("space", F.struct((-F.round("prec", 9)).alias("p"), c("space"))).alias("space"), F.max(F.round("prec", 9)).alias("prec"))


def leave_one_out(x: DataFrame, C: float = 1.0, max_epochs: int = 200) -> DataFrame:  # noqa: N803
    """topic, space, err, rec, prec by as many retrainings as there are examples, spread over the cluster by left-out document."""
    docs = x.where(c("feature") == BIAS).select("topic", "space", c("doc_id").alias("left_out"), c("y").alias("truth"))
    folds = docs.join(x, ["topic", "space"])

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        topic, space, out = key
        pdf = pdf.sort_values(["doc_id", "feature"], kind="stable")
        names, column = np.unique(pdf.feature.to_numpy(dtype=str), return_inverse=True)
        ids, start = np.unique(pdf.doc_id.to_numpy(), return_index=True)
        ends, values, y = np.append(start[1:], len(pdf)), pdf.w.to_numpy(dtype=float), pdf.y.to_numpy()[start]
        rows = [(column[s:e], values[s:e]) for s, e in zip(start, ends, strict=True)]
        keep = [i for i in range(len(ids)) if ids[i] != out]
        w, _, _ = solve_dual([rows[i] for i in keep], y[keep], len(names), C, max_epochs)
        i = int(np.flatnonzero(ids == out)[0])
        return pd.DataFrame({"topic": [topic], "space": [space], "truth": [int(y[i])], "res": [1 if float(w[rows[i][0]] @ rows[i][1]) > 0 else -1]})

    res = folds.groupBy("topic", "space", "left_out").applyInPandas(run, "topic string, space string, truth int, res int")
    s = res.groupBy("topic", "space").agg(F.count(F.lit(1)).alias("n"), F.count_if(c("truth") != c("res")).alias("wrong"), F.count_if((c("truth") == 1) & (c("res") == 1)).alias("tp"), F.count_if(c("truth") == 1).alias("pos"), F.count_if(c("res") == 1).alias("yes"))
    return s.select("topic", "space", (c("wrong") / c("n")).alias("err"), F.when(c("pos") > 0, c("tp") / c("pos")).otherwise(0.0).alias("rec"), F.when(c("yes") > 0, c("tp") / c("yes")).otherwise(0.0).alias("prec"))


def ranked_grid(estimates: DataFrame) -> DataFrame:
    """Of several feature counts (column k) the one with the best estimated precision per topic; the smaller of equals."""
    w = W.partitionBy("topic").orderBy(F.round("prec", 9).desc(), "k")
    return estimates.withColumn("r", F.row_number().over(w)).where("r = 1").select("topic", "k", "prec")
