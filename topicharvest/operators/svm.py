"""Linear max-margin classifiers, one for each (topic, space).

examples: rows (topic, space, doc_id, y, feature, w), y = +1 or -1, with the topic's own features only. A bias is a
feature of constant value 1 in every example. Results: model (topic, space, feature, w), duals (topic, space, doc_id, y,
alpha, xi), meta (topic, space, b, norm_w, r2, n, epochs).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import BROADCAST_KEYS, cut, kept, small

c = F.col
BIAS = "(bias)"
#: A dual problem of up to this many examples is solved in one task, a larger one in blocks of at most about BLOCK examples.
DUAL_EXAMPLES = 150_000
BLOCK = 10_000


@dataclass
class Trained:
    model: DataFrame
    meta: DataFrame
    duals: DataFrame | None = None


def examples(vectors: DataFrame, training: DataFrame, features: DataFrame | None = None, space: str = "t") -> DataFrame:
    """Every topic's positives against its siblings' positives; vectors (doc_id, feature, w), features (topic, term)."""
    topics = training.select("parent", c("topic").alias("own")).distinct()
    labelled = training.join(F.broadcast(topics), "parent").select(c("own").alias("topic"), "doc_id", F.when(c("topic") == c("own"), 1).otherwise(-1).alias("y"))
    labelled = small(labelled, BROADCAST_KEYS)
    x = labelled.join(vectors, "doc_id")
    if features is not None:
        x = x.join(F.broadcast(features.select("topic", c("term").alias("feature"))), ["topic", "feature"])
    x = x.select("topic", "doc_id", "y", "feature", "w").unionByName(labelled.select("topic", "doc_id", "y", F.lit(BIAS).alias("feature"), F.lit(1.0).alias("w")))
    return x.withColumn("space", F.lit(space))


def by_count(x: DataFrame, features: DataFrame, counts) -> DataFrame:
    """The examples with the best features (topic, term, rank) alone, for several numbers of them at once: the number is the space."""
    ranks = F.broadcast(features.select("topic", c("term").alias("feature"), "rank"))
    wanted = F.array_compact(F.array(*[F.when(F.coalesce("rank", F.lit(0)) <= k, F.lit(str(k))) for k in counts]))
    return x.drop("space").join(ranks, ["topic", "feature"], "left").withColumn("space", F.explode(wanted)).drop("rank")


def solve_dual(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, width: int, C: float = 1.0, max_epochs: int = 200, tol: float = 1e-4, seed: int = 5):  # noqa: N803
    """Dual coordinate descent: (w, alpha, epochs). Each row is (indices, values); C may differ from row to row.

    Examples at a bound whose gradient lies beyond the last pass's violations are passed over until the others agree; then all are asked again,
    and only a pass over all of them ends the search.
    """
    rng, n = np.random.default_rng(seed), len(rows)
    w, alpha = np.zeros(width), [0.0] * n
    cost = np.broadcast_to(np.asarray(C, dtype=float), n).tolist()
    square = [float(v @ v) for _, v in rows]
    signed = [(at, yi * v) for (at, v), yi in zip(rows, np.asarray(y).tolist(), strict=True)]
    every = np.array([i for i in range(n) if square[i]], dtype=int)
    live, upper, lower, epoch = every, np.inf, -np.inf, 0
    for epoch in range(1, max_epochs + 1):
        most, least, left = -np.inf, np.inf, []
        for i in rng.permutation(live).tolist():
            at, v = signed[i]
            g, before = float(w.take(at) @ v) - 1, alpha[i]
            if (before == 0 and g > upper) or (before == cost[i] and g < lower):
                continue
            left.append(i)
            pg = min(g, 0.0) if before == 0 else max(g, 0.0) if before == cost[i] else g
            if pg > most:
                most = pg
            if pg < least:
                least = pg
            if abs(pg) > 1e-12:
                alpha[i] = min(max(before - g / square[i], 0.0), cost[i])
                w[at] += (alpha[i] - before) * v
        if most - least < tol:
            if len(live) == len(every):
                break
            live, upper, lower = every, np.inf, -np.inf
        else:
            live, upper, lower = np.array(left, dtype=int), most if most > 0 else np.inf, least if least < 0 else -np.inf
    return w, np.array(alpha), epoch


_DUAL_SCHEMA = "topic string, space string, kind string, feature string, doc_id long, y int, a double, b double, c double, n long"


def _packed(x: DataFrame) -> tuple[DataFrame, dict]:
    """(an example in a row each: topic, space, doc_id, y, i, w, with the numbers of its features in order; the features' names of each problem)."""
    spark, names = x.sparkSession, {}
    for r in x.select("topic", "space", "feature").distinct().orderBy("topic", "space", "feature").collect():  # models: features selected
        names.setdefault((r.topic, r.space), []).append(r.feature)
    at = F.broadcast(spark.createDataFrame([(*k, f, i) for k, fs in names.items() for i, f in enumerate(fs)], "topic string, space string, feature string, i int"))
    rows = x.join(at, ["topic", "space", "feature"]).groupBy("topic", "space", "doc_id", "y").agg(F.array_sort(F.collect_list(F.struct("i", "w"))).alias("v"))
    return kept(rows.select("topic", "space", "doc_id", "y", c("v.i").alias("i"), c("v.w").alias("w"))), names


def _dual_group(held, C: float, max_epochs: int, balance: bool):  # noqa: N803
    """One problem, its examples packed: only its arrays are in the task's memory."""

    def run(key, table):
        import pyarrow as pa
        import pyarrow.compute

        topic, space = (k.as_py() for k in key)
        names = held.value[topic, space]
        docs, y = table.column("doc_id").to_numpy(), table.column("y").to_numpy()
        start = np.concatenate([[0], np.cumsum(pa.compute.list_value_length(table.column("i")).to_numpy())])
        column, values = pa.compute.list_flatten(table.column("i")).to_numpy().astype(np.intp), pa.compute.list_flatten(table.column("w")).to_numpy()
        order = np.argsort(docs, kind="stable")
        docs, y = docs[order], y[order]
        rows = [(column[start[j] : start[j + 1]], values[start[j] : start[j + 1]]) for j in order.tolist()]
        cost = np.where(y == 1, C * len(y) / (2 * max(1, (y == 1).sum())), C * len(y) / (2 * max(1, (y == -1).sum()))) if balance else C
        w, alpha, epochs = solve_dual(rows, y, len(names), cost, max_epochs)
        xi = np.array([max(0.0, 1 - yi * float(w[at] @ v)) for (at, v), yi in zip(rows, y, strict=True)])
        r2 = max((float(v @ v) for _, v in rows), default=0.0)
        bias = float(w[[i for i, f in enumerate(names) if f == BIAS]].sum())
        norm = float(np.sqrt((w**2).sum() - bias**2))
        model = [(f, v) for f, v in zip(names, w.tolist(), strict=True) if f != BIAS and v != 0]
        m, n = len(model), len(docs)
        gap = lambda k: [None] * k
        columns = (
            [topic] * (m + n + 1), [space] * (m + n + 1), ["w"] * m + ["a"] * n + ["m"], [f for f, _ in model] + gap(n + 1), gap(m) + docs.tolist() + [None], gap(m) + y.tolist() + [epochs],
            [v for _, v in model] + alpha.tolist() + [bias], gap(m) + xi.tolist() + [norm], gap(m + n) + [r2], gap(m + n) + [n])
        kinds = {"string": pa.string(), "long": pa.int64(), "int": pa.int32(), "double": pa.float64()}
        fields = [f.split(" ") for f in _DUAL_SCHEMA.split(", ")]
        return pa.table([pa.array(v, kinds[k]) for v, (_, k) in zip(columns, fields, strict=True)], names=[f for f, _ in fields])

    return run


def train_dual(x: DataFrame, C: float = 1.0, max_epochs: int = 200, balance: bool = False) -> Trained:  # noqa: N803
    """balance=True gives both classes the same total cost, for topics that are rare among their siblings."""
    packed, names = _packed(x)
    most = packed.groupBy("topic", "space").count().agg(F.max("count")).first()[0] or 0
    if most > DUAL_EXAMPLES:
        return train_dual_blocks(packed, names, C, max_epochs, balance)
    held = x.sparkSession.sparkContext.broadcast(names)
    # so many tasks that few hold two problems; the number is given, so that small ones aren't put together
    dealt = packed.repartition(min(2_000, 4 * len(names)), "topic", "space")
    out = cut(dealt.groupBy("topic", "space").applyInArrow(_dual_group(held, C, max_epochs, balance), _DUAL_SCHEMA))
    return Trained(
        out.where("kind = 'w'").select("topic", "space", "feature", c("a").alias("w")),
        out.where("kind = 'm'").select("topic", "space", c("a").alias("b"), c("b").alias("norm_w"), c("c").alias("r2"), "n", c("y").alias("epochs")),
        out.where("kind = 'a'").select("topic", "space", "doc_id", "y", c("a").alias("alpha"), c("b").alias("xi")),
    )


def _block_step(held, C: float, balance: bool):  # noqa: N803
    """(key, (alpha, w's change, violation)) of a block after one pass over it; the other blocks may move as far at the same time."""

    def run(pair):
        (key, (_, y, start, column, values)), alpha = pair
        problem, block = key[:2], key[2]
        w, blocks, pos, neg, round_ = held.value[problem]
        alpha = np.zeros(len(y)) if alpha is None else alpha.copy()
        n = pos + neg
        cost = np.where(y == 1, C * n / (2 * max(1, pos)), C * n / (2 * max(1, neg))) if balance else np.full(len(y), C)
        change, most, least = np.zeros(len(w)), -np.inf, np.inf
        for i in np.random.default_rng([round_, block]).permutation(len(y)):
            at, v = column[start[i] : start[i + 1]], values[start[i] : start[i + 1]]
            square = float(v @ v)
            if square == 0:
                continue
            before = y[i] * float(w[at] @ v) - 1
            pg = min(before, 0.0) if alpha[i] == 0 else max(before, 0.0) if alpha[i] == cost[i] else before
            most, least = max(most, pg), min(least, pg)
            g = before + blocks * y[i] * float(change[at] @ v)
            new = min(max(alpha[i] - g / (blocks * square), 0.0), cost[i])
            if new != alpha[i]:
                change[at] += (new - alpha[i]) * y[i] * v
                alpha[i] = new
        return key, alpha, change, most, least

    return run


def train_dual_blocks(rows: DataFrame, names: dict, C: float = 1.0, max_epochs: int = 200, balance: bool = False, tol: float = 1e-2) -> Trained:  # noqa: N803
    """The dual problem for any number of examples: each round every block of examples makes one pass from the common w, and all changes
    are added. A block counts its own change as often as there are blocks, so that the sum of all never raises the objective.

    Workers hold a block and the models, the driver the models alone. It ends once no example's gradient differs by more than tol,
    or after max_epochs rounds; `epochs` of meta says how many there were.
    """
    from pyspark import StorageLevel

    spark, sc = rows.sparkSession, rows.sparkSession.sparkContext
    sizes = {(r.topic, r.space): (r.pos, r.neg) for r in rows.groupBy("topic", "space").agg(F.count_if(c("y") == 1).alias("pos"), F.count_if(c("y") == -1).alias("neg")).collect()}
    blocks = {k: -(-(p + n) // BLOCK) for k, (p, n) in sizes.items()}
    many = F.broadcast(spark.createDataFrame([(*k, n) for k, n in blocks.items()], "topic string, space string, blocks int"))
    rows = rows.join(many, ["topic", "space"]).select("topic", "space", F.pmod(F.xxhash64("doc_id"), c("blocks")).cast("int").alias("block"), "doc_id", "y", "i", "w")

    def pack(key, pdf):
        import pickle

        pdf = pdf.sort_values("doc_id", kind="stable")
        start = np.concatenate([[0], np.cumsum([len(i) for i in pdf["i"]])])
        body = (pdf.doc_id.to_numpy(), pdf.y.to_numpy(), start, np.concatenate(list(pdf["i"])).astype(np.int32), np.concatenate(list(pdf.w)).astype(float))
        return pd.DataFrame([(*key, pickle.dumps(body))], columns=["topic", "space", "block", "body"])

    def unpack(r):
        import pickle

        return (r.topic, r.space, r.block), pickle.loads(r.body)

    packed = cut(rows.groupBy("topic", "space", "block").applyInPandas(pack, "topic string, space string, block int, body binary")).rdd.map(unpack)
    w = {k: np.zeros(len(fs)) for k, fs in names.items()}
    done, epochs, alphas, older = set(), dict.fromkeys(names, 0), packed.map(lambda p: None), None
    for epoch in range(1, max_epochs + 1):
        held, over = sc.broadcast({k: (w[k], blocks[k], *sizes[k], epoch) for k in names}), frozenset(done)
        step = _block_step(held, C, balance)
        new = packed.zip(alphas).map(lambda p, over=over, step=step: (p[0][0], p[1], None, 0.0, 0.0) if p[0][0][:2] in over else step(p)).persist(StorageLevel.DISK_ONLY)
        if epoch % 10 == 0:
            new.checkpoint()
        sums = new.filter(lambda r: r[2] is not None).map(lambda r: (r[0][:2], (r[2], r[3], r[4]))).reduceByKey(lambda a, b: (a[0] + b[0], max(a[1], b[1]), min(a[2], b[2]))).collectAsMap()  # a model each
        for k, (change, most, least) in sums.items():
            w[k], epochs[k] = w[k] + change, epoch
            if max(most, 0.0) - min(least, 0.0) < tol:  # all gradients may be equal and not 0 at first
                done.add(k)
        if older is not None:
            older.unpersist()
        alphas, older = new.map(lambda r: r[1]), new
        if len(done) == len(names):
            break
    last = sc.broadcast(w)

    def results(pair):
        (key, (docs, y, start, column, values)), alpha = pair
        v = last.value[key[:2]]
        for i, d in enumerate(docs):
            some = values[start[i] : start[i + 1]]
            xi = max(0.0, float(1 - y[i] * float(v[column[start[i] : start[i + 1]]] @ some)))
            yield key[0], key[1], int(d), int(y[i]), float(alpha[i]), xi, float(some @ some)

    duals = cut(spark.createDataFrame(packed.zip(alphas).flatMap(results), "topic string, space string, doc_id long, y int, alpha double, xi double, s double"))
    model = [(*k, f, float(v)) for k, fs in names.items() for f, v in zip(fs, w[k], strict=True) if f != BIAS and v != 0]
    meta = [(*k, float(w[k][fs.index(BIAS)]), float(np.sqrt(sum(v * v for f, v in zip(fs, w[k], strict=True) if f != BIAS))), epochs[k]) for k, fs in names.items()]
    meta = spark.createDataFrame(meta, "topic string, space string, b double, norm_w double, epochs int")
    more = duals.groupBy("topic", "space").agg(F.max("s").alias("r2"), F.count(F.lit(1)).alias("n"))
    return Trained(spark.createDataFrame(model, "topic string, space string, feature string, w double"), meta.join(more, ["topic", "space"]).select("topic", "space", "b", "norm_w", "r2", "n", "epochs"), duals.drop("s"))


def _step_kernel(held):
    """Sums of k*y*w of packed examples within the margin, by (problem, feature): a task emits each of its features once."""

    def run(batches):
        import pyarrow as pa
        import pyarrow.compute

        problems, names, w, k = held.value
        sums, met = np.zeros(len(problems) * len(names)), np.zeros(len(problems) * len(names), dtype=bool)
        for b in batches:
            if not b.num_rows:
                continue
            rows = np.array([problems[key] for key in zip(b.column("topic").to_pylist(), b.column("space").to_pylist(), strict=True)])
            y = b.column("y").to_numpy(zero_copy_only=False)
            coded = b.column("features").flatten().dictionary_encode()
            code = np.array([names[f] for f in coded.dictionary.to_pylist()])[coded.indices.to_numpy(zero_copy_only=False)]
            size = pa.compute.list_value_length(b.column("features")).to_numpy(zero_copy_only=False)
            values, each = b.column("ws").flatten().to_numpy(zero_copy_only=False), np.repeat(np.arange(len(y)), size)
            at = rows[each] * len(names) + code
            if w is not None:
                near = (np.round(y * np.bincount(each, values * w[at], len(y)), 9) < 1)[each]
                at, values, each = at[near], values[near], each[near]
            sums += np.bincount(at, k[rows, (y == 1).astype(int)][each] * y[each] * values, len(sums))
            met[at] = True
        some = np.flatnonzero(met)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(sums[some])], names=["at", "g"])

    return run


def train_subgradient(x: DataFrame, C: float = 0.05, epochs: int = 5) -> Trained:  # noqa: N803
    """Full-batch sub-gradient steps, w0 = 0, step 1/(lambda t) with lambda = 1/(Cn).

    Both classes weigh the same in a step, since a topic has few positives and all its siblings' documents as negatives.
    An example is packed into a row once; a step reads the rows and shuffles sums by feature only. The driver and the tasks
    hold the hyperplanes: the features selected by the number of models.
    """
    spark = x.sparkSession
    packed = kept(x.groupBy("topic", "space", "doc_id", "y").agg(F.collect_list("feature").alias("features"), F.collect_list("w").alias("ws")).drop("doc_id"))
    square = F.aggregate("ws", F.lit(0.0), lambda acc, v: acc + v * v)
    sizes = packed.groupBy("topic", "space").agg(F.count_if(c("y") == 1).alias("pos"), F.count_if(c("y") == -1).alias("neg"), F.max(square).alias("r2")).orderBy("topic", "space").collect()
    names = {r[0]: i for i, r in enumerate(packed.select(F.explode("features").alias("f")).distinct().orderBy("f").collect())}
    problems = {(r.topic, r.space): i for i, r in enumerate(sizes)}
    k = np.array([[(r.pos + r.neg) / (2.0 * max(1, n)) for n in (r.neg, r.pos)] for r in sizes]).reshape(-1, 2)
    w, known = None, None
    for t in range(1, epochs + 1):
        held = spark.sparkContext.broadcast((problems, names, w, k))
        got = packed.mapInArrow(_step_kernel(held), "at long, g double").groupBy("at").agg(F.sum("g").alias("g")).toPandas()
        at, g = got["at"].to_numpy(dtype=int), got["g"].to_numpy(dtype=float)
        if w is None:
            w, known = np.zeros(len(problems) * len(names)), np.sort(at)
            w[at] = C * g
        else:
            w *= 1 - 1 / t
            w[at] += C / t * g
        held.unpersist()
    inverse, keys, metas, rows = list(names), list(problems), [], []
    for i, r in enumerate(sizes):
        own = known[(known >= i * len(names)) & (known < (i + 1) * len(names))]
        one = [(inverse[j - i * len(names)], float(w[j])) for j in own]
        metas.append((*keys[i], sum(v for f, v in one if f == BIAS), float(np.sqrt(sum(v * v for f, v in one if f != BIAS))), epochs, r.r2, r.pos + r.neg))
        rows += [(*keys[i], f, v) for f, v in one if f != BIAS]
    model = spark.createDataFrame(rows, "topic string, space string, feature string, w double")
    return Trained(cut(model), spark.createDataFrame(metas, "topic string, space string, b double, norm_w double, epochs int, r2 double, n long"))


def margins(x: DataFrame, trained: Trained, C: float = 0.05) -> DataFrame:  # noqa: N803
    """topic, space, doc_id, y, alpha, xi of the examples from their margins: alpha is 0 beyond the margin 1 and C (the careful choice) up to it."""
    w = trained.model.unionByName(trained.meta.select("topic", "space", F.lit(BIAS).alias("feature"), c("b").alias("w")))
    f = x.join(F.broadcast(w.withColumnRenamed("w", "v")), ["topic", "space", "feature"], "left").groupBy("topic", "space", "doc_id", "y").agg(F.round(c("y") * F.sum(c("w") * F.coalesce("v", F.lit(0.0))), 9).alias("m"))
    return f.select("topic", "space", "doc_id", "y", F.when(c("m") > 1, 0.0).otherwise(float(C)).alias("alpha"), F.greatest(F.lit(0.0), 1 - c("m")).alias("xi"))


def train_primal(x: DataFrame, C: float = 1.0, max_iter: int = 60) -> Trained:  # noqa: N803
    """Any number of examples: MLlib's distributed solver, one topic after another; duals follow from the margins.

    With the margin m an example has alpha 0 beyond 1, C below 1, and C (the careful choice) at 1.
    """
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.functions import array_to_vector

    spark, models, metas, duals = x.sparkSession, [], [], []
    every = cut(x)
    x = every.where(c("feature") != BIAS)
    for topic, space in sorted(tuple(r) for r in x.select("topic", "space").distinct().collect()):
        own = x.where((c("topic") == topic) & (c("space") == space))
        names = [r[0] for r in own.select("feature").distinct().orderBy("feature").collect()]  # as many as were selected
        at = spark.createDataFrame([(f, i) for i, f in enumerate(names)], "feature string, i int")
        # an example without any of the features counts by its bias alone
        labelled = every.where((c("topic") == topic) & (c("space") == space) & (c("feature") == BIAS)).select("doc_id", "y")
        packed = labelled.join(own.join(F.broadcast(at), "feature").groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("i", "w"))).alias("m")), "doc_id", "left")
        dense = packed.select("doc_id", "y", F.transform(F.sequence(F.lit(0), F.lit(len(names) - 1)), lambda i: F.coalesce(F.try_element_at(c("m"), i), F.lit(0.0))).alias("v"))
        data = cut(dense.select("doc_id", "y", array_to_vector("v").alias("features"), ((c("y") + 1) / 2).alias("label")))
        n = data.count()
        fit = LinearSVC(maxIter=max_iter, regParam=1 / (C * n), standardization=False).fit(data)
        w, b = fit.coefficients.toArray(), float(fit.intercept)
        models.append(spark.createDataFrame([(topic, space, f, float(v)) for f, v in zip(names, w, strict=True) if v], "topic string, space string, feature string, w double"))
        sums = own.join(F.broadcast(models[-1].select("feature", c("w").alias("v"))), "feature", "left").groupBy("doc_id").agg(F.sum(c("w") * F.coalesce("v", F.lit(0.0))).alias("f"), F.sum(c("w") * c("w")).alias("s"))
        margins = labelled.join(sums, "doc_id", "left").select("doc_id", "y", (F.coalesce("f", F.lit(0.0)) + b).alias("f"), (F.coalesce("s", F.lit(0.0)) + 1).alias("s"))
        margins = cut(margins)
        metas.append((topic, space, b, float(np.sqrt((w**2).sum())), float(margins.agg(F.max("s")).first()[0]), n, max_iter))
        m = c("y") * c("f")
        duals.append(margins.select(F.lit(topic).alias("topic"), F.lit(space).alias("space"), "doc_id", "y", F.when(m > 1, 0.0).otherwise(float(C)).alias("alpha"), F.greatest(F.lit(0.0), 1 - m).alias("xi")))
    model, dual = models[0], duals[0]
    for a, b_ in zip(models[1:], duals[1:], strict=True):
        model, dual = model.unionByName(a), dual.unionByName(b_)
    return Trained(model, spark.createDataFrame(metas, "topic string, space string, b double, norm_w double, r2 double, n long, epochs int"), dual)


def train_svm(x: DataFrame, C: float = 1.0, solver: str = "dual", **options) -> Trained:  # noqa: N803
    return {"dual": train_dual, "primal": train_primal, "subgradient": train_subgradient}[solver](x, C, **options)


def decide(vectors: DataFrame, trained: Trained, docs: DataFrame, scorer: str = "join") -> DataFrame:
    """doc_id, topic, space, f, confidence, res for every doc of `docs` and every model.

    scorer: "join" (broadcast join on the feature, partial sums), "packed" (weight arrays, no shuffle of features beyond a
    document's own) or "arrow" (a dictionary in Python workers). The model is bounded by the features selected.
    """
    return {"join": _by_join, "packed": _by_arrays, "arrow": _by_arrow}[scorer](vectors, trained, docs)


def _finish(sums: DataFrame) -> DataFrame:
    f = c("s") + c("b")
    return sums.select("doc_id", "topic", "space", f.alias("f"), F.when(c("norm_w") > 0, f / c("norm_w")).otherwise(0.0).alias("confidence"), F.when(F.round(f, 9) > 0, 1).otherwise(-1).alias("res"))


def score_all(weighted: DataFrame, trained: Trained, docs: DataFrame, space: str = "t") -> DataFrame:
    """doc_id, topic, f, conf of docs under every model of a space, from weights (doc_id, feature, w) that aren't normed yet.

    A document's norm is summed as if it were one more topic, so that the weights are read once.
    """
    model = trained.model.where(c("space") == space).groupBy("feature").agg(F.collect_list(F.struct("topic", c("w").alias("v"))).alias("ms"))
    norm = F.struct(F.lit(None).cast("string").alias("topic"), c("w").alias("v"))
    each = weighted.join(F.broadcast(model), "feature", "left").select("doc_id", "w", F.explode(F.when(c("ms").isNull(), F.array(norm)).otherwise(F.concat("ms", F.array(norm)))).alias("m"))
    sums = each.groupBy("doc_id", "m.topic").agg(F.sum(c("w") * c("m.v")).alias("s"))
    packed = sums.groupBy("doc_id").agg(F.sqrt(F.max(F.when(c("topic").isNull(), c("s")))).alias("norm"), F.map_from_entries(F.collect_list(F.when(c("topic").isNotNull(), F.struct("topic", "s")))).alias("all"))
    meta = F.broadcast(trained.meta.where(c("space") == space).select("topic", "b", "norm_w"))
    both = docs.select("doc_id").join(packed, "doc_id", "left").crossJoin(meta)
    f = F.coalesce(F.try_element_at("all", c("topic")) / c("norm"), F.lit(0.0)) + c("b")
    return both.select("doc_id", "topic", f.alias("f"), F.when(c("norm_w") > 0, f / c("norm_w")).otherwise(0.0).alias("conf"))


def _by_join(vectors, trained, docs):
    hits = vectors.join(F.broadcast(trained.model.withColumnRenamed("w", "v")), "feature").select("doc_id", "topic", "space", (c("w") * c("v")).alias("x"))
    every = docs.select("doc_id").crossJoin(F.broadcast(trained.meta.select("topic", "space"))).withColumn("x", F.lit(0.0))
    sums = hits.unionByName(every).groupBy("doc_id", "topic", "space").agg(F.sum("x").alias("s"))
    return _finish(sums.join(F.broadcast(trained.meta), ["topic", "space"]))


def _by_arrays(vectors, trained, docs):
    spark = vectors.sparkSession
    rows = trained.model.collect()  # a model: features selected x topics
    names = sorted({r.feature for r in rows})
    at = {f: i for i, f in enumerate(names)}
    dense: dict = {(r.topic, r.space): [0.0] * len(names) for r in trained.meta.collect()}
    for r in rows:
        dense[r.topic, r.space][at[r.feature]] = r.w
    index = F.broadcast(spark.createDataFrame([(f, i) for f, i in at.items()], "feature string, i int"))
    table = F.broadcast(spark.createDataFrame([(*k, v) for k, v in dense.items()], "topic string, space string, weights array<double>"))
    packed = vectors.join(index, "feature").groupBy("doc_id").agg(F.collect_list(F.struct("i", "w")).alias("terms"))
    both = docs.select("doc_id").join(packed, "doc_id", "left").crossJoin(table)
    s = F.aggregate(F.coalesce("terms", F.array().cast("array<struct<i:int,w:double>>")), F.lit(0.0), lambda acc, x: acc + x["w"] * F.get(c("weights"), x["i"]))
    return _finish(both.select("doc_id", "topic", "space", s.alias("s")).join(F.broadcast(trained.meta), ["topic", "space"]))


def _by_arrow(vectors, trained, docs):
    import pyarrow as pa

    model: dict = {}
    for r in trained.model.collect():
        model.setdefault(r.feature, []).append((r.topic, r.space, r.w))
    held = vectors.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            out = ([], [], [], [])
            for d, f, w in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                for topic, space, v in held.value.get(f, ()):
                    for k, x in zip(out, (d, topic, space, w * v), strict=True):
                        k.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(k, t) for k, t in zip(out, (pa.int64(), pa.string(), pa.string(), pa.float64()), strict=True)], names=["doc_id", "topic", "space", "x"])

    hits = vectors.select("doc_id", "feature", "w").mapInArrow(run, "doc_id long, topic string, space string, x double")
    every = docs.select("doc_id").crossJoin(F.broadcast(trained.meta.select("topic", "space"))).withColumn("x", F.lit(0.0))
    sums = hits.unionByName(every).groupBy("doc_id", "topic", "space").agg(F.sum("x").alias("s"))
    return _finish(sums.join(F.broadcast(trained.meta), ["topic", "space"]))


def score_training(x: DataFrame, trained: Trained) -> DataFrame:
    """Confidence of the training examples under their own model."""
    s = x.join(F.broadcast(trained.model.withColumnRenamed("w", "v")), ["topic", "space", "feature"], "left").groupBy("topic", "space", "doc_id", "y").agg(F.sum(c("w") * F.coalesce("v", F.lit(0.0))).alias("s"))
    out = s.join(F.broadcast(trained.meta), ["topic", "space"])
    return out.select("topic", "space", "doc_id", "y", ((c("s") + c("b")) / c("norm_w")).alias("confidence"))
