"""The two learned measures: a Bayes mixture over coauthors and a support vector machine."""

from __future__ import annotations

from zlib import crc32

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Bibliography
from .fixtures import train_test
from .split import ids_of
from .stored import write

TINY = 1e-12


def coauthors_of(b: Bibliography, own: DataFrame) -> DataFrame:
    """(id, citation_id, author_id, ...): coauthors of the given works (id, citation_id, ...), looked up from these works."""
    return b.authorship.filter("position > 0").join(own, "citation_id").filter("author_id <> id")


def nb_fit(b: Bibliography, half: int = 0, ids: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Joint works (id, author_id, n) and per name (id, works, solo, n_freq, n_inf) of one half of the works, of the given (id) only."""
    own = train_test(b, ids).filter(F.col("part") == half).select(F.col("author_id").alias("id"), "citation_id")
    co = coauthors_of(b, own).select("id", "citation_id", "author_id")
    joint = co.groupBy("id", "author_id").agg(F.count("*").alias("n"))
    with_co = co.groupBy("id").agg(F.count_distinct("citation_id").alias("with_co"))
    slots = joint.groupBy("id").agg(F.sum(F.when(F.col("n") >= 2, F.col("n")).otherwise(0)).alias("n_freq"), F.sum(F.when(F.col("n") < 2, F.col("n")).otherwise(0)).alias("n_inf"))
    stats = own.groupBy("id").agg(F.count("*").alias("works")).join(with_co, "id", "left").join(slots, "id", "left").fillna(0, ["with_co", "n_freq", "n_inf"])
    return joint, stats.select("id", "works", (F.col("works") - F.col("with_co")).alias("solo"), "n_freq", "n_inf")


def nb_score(b: Bibliography, pairs: DataFrame, lam: float = 0.5, mixture: str = "coauthor", support: str = "all", trained_on: str = "candidate") -> DataFrame:
    """(x, y, score): log posterior of y given the coauthors of x's test half, inside each block.

    mixture 'printed' weighs the infrequent part by the chance of working alone;
    support 'shared' multiplies only over coauthors known from y's training half;
    trained_on 'query' fits the model of x and tests the coauthors of y.
    """
    model, tested = ("y", "x") if trained_on == "candidate" else ("x", "y")
    joint, stats = nb_fit(b, ids=pairs.select(F.col(model).alias("id")).distinct())
    test = train_test(b, pairs.select(F.col(tested).alias("id")).distinct()).filter("part = 1").select(F.col("author_id").alias("id"), "citation_id")
    asked = coauthors_of(b, test).select(F.col("id").alias(tested), F.col("author_id").alias("a")).distinct()
    st = pairs.join(stats.withColumnRenamed("id", model), model, "left").fillna(0, ["works", "solo", "n_freq", "n_inf"])
    block = st.groupBy("x").agg(F.sum("works").alias("block_works"))
    vocabulary = pairs.join(joint.select(F.col("id").alias(model), "author_id"), model).groupBy("x").agg(F.count_distinct("author_id").alias("v"))
    st = st.join(block, "x").join(vocabulary, "x", "left").fillna(0, ["v"])
    rows = st.join(asked, tested, "left").join(joint.select(F.col("id").alias(model), F.col("author_id").alias("a"), "n"), [model, "a"], "left")
    if support == "shared":
        rows = rows.withColumn("a", F.when(F.col("n").isNotNull(), F.col("a")))
    ratio = lambda a, c: F.coalesce(F.try_divide(a, c), F.lit(0.0))
    alone = ratio(F.col("solo"), F.col("works"))
    freq = ratio(F.col("n_freq"), F.col("n_freq") + F.col("n_inf"))
    often = ratio(F.col("n"), F.col("n_freq")) * freq * (1 - alone)
    seldom = ratio(F.coalesce("n", F.lit(0)) + F.lit(lam), F.col("n_inf") + lam * F.col("v")) * (1 - freq) * (alone if mixture == "printed" else 1 - alone)
    p = F.when(F.col("n") >= 2, often).otherwise(seldom)
    logs = F.when(F.col("a").isNotNull(), F.log(F.greatest(p, F.lit(TINY)))).otherwise(0.0)
    prior = F.log(F.greatest(ratio(F.col("works"), F.col("block_works")), F.lit(TINY)))
    return rows.groupBy("x", "y").agg((F.sum(logs) + F.max(prior)).alias("score"))


def kernel(a: np.ndarray, b: np.ndarray, kind: str = "rbf", gamma: float = 1.0, degree: int = 3) -> np.ndarray:
    if kind == "linear":
        return a @ b.T
    if kind == "poly":
        return (gamma * (a @ b.T) + 1) ** degree
    if kind == "sigmoid":
        return np.tanh(gamma * (a @ b.T) - 1)
    d = (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * a @ b.T
    return np.exp(-gamma * np.maximum(d, 0))


def svm_dual(k: np.ndarray, y: np.ndarray, c: float = 1.0, sweeps: int = 40, seed: int = 5) -> np.ndarray:
    """Coefficients alpha * y of a maximum-margin machine by dual coordinate ascent; the bias is a constant feature."""
    k = k + 1.0
    alpha, f, r = np.zeros(len(y)), np.zeros(len(y)), np.random.default_rng(seed)
    for _ in range(sweeps):
        for i in r.permutation(len(y)):
            new = min(max(alpha[i] + (1 - y[i] * f[i]) / max(k[i, i], 1e-9), 0.0), c)
            if new != alpha[i]:
                f += (new - alpha[i]) * y[i] * k[i]
                alpha[i] = new
    return alpha * y


def _unit(m: np.ndarray) -> np.ndarray:
    return m / np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-12)


def in_training(names: np.ndarray) -> np.ndarray:
    """Which names of a block are the first half, by a hash of the name's id."""
    rank = np.argsort(np.argsort([crc32(str(int(y)).encode()) for y in names], kind="stable"), kind="stable")
    return rank < (len(names) + 1) // 2


def block_scores(halves: np.ndarray, own: np.ndarray, train: np.ndarray, gamma: float | None, c: float, kind: str, negatives: int) -> np.ndarray:
    """Similarities of the names of a block to its query.

    halves: coauthor counts (2 halves of works, names, coauthors); own: of all works of the query;
    train: names of the first half of the block.  A machine is fitted on the names of one half
    and scores the other half's; then the halves are exchanged, so that every name is scored
    by a machine that has not seen it.
    """
    both = halves.sum(0)
    gamma = 1 / max(halves.shape[2], 1) if gamma is None else gamma
    test = np.abs(both - own)
    raw = np.empty(len(both))
    for part in (train, ~train):
        asked = np.flatnonzero(~part)
        full = np.flatnonzero(part & (halves.sum(2) > 0).all(0))  # names with coauthors in both halves of their works
        if len(full) < 2:
            raw[asked] = -np.linalg.norm(test[asked], axis=1)
            continue
        shift = [np.roll(full, -(i + 1) * max(1, len(full) // (negatives + 1))) for i in range(negatives)]
        no = [np.abs(halves[0, full] - halves[1, s])[full != s] for s in shift]
        examples = np.concatenate([np.abs(halves[0, full] - halves[1, full]), *no])
        label = np.concatenate([np.ones(len(full)), -np.ones(len(examples) - len(full))])
        coef = svm_dual(kernel(examples, examples, kind, gamma), label, c)
        raw[asked] = (kernel(test[asked], examples, kind, gamma) + 1.0) @ coef
    return 1 / (1 + np.exp(-np.clip(raw, -500, 500)))


def svm_score(b: Bibliography, pairs: DataFrame, gamma: float | None = None, c: float = 1.0, kind: str = "rbf", negatives: int = 3) -> DataFrame:
    """(x, y, score in 0..1): machines for each block, fitted on one half of its names and asked about the other half.

    YES examples: the two halves of one name's works; NO examples: halves of different names,
    ``negatives`` for each name.  An example is the vector of absolute differences of coauthor
    counts over the block's coauthors; gamma None is one over their number.  The query is in
    neither half.  A block is bounded by the sample size, not by the data.
    """
    held = train_test(b, ids_of(pairs)).select(F.col("author_id").alias("id"), "citation_id", "part")
    tokens = coauthors_of(b, held).groupBy(F.col("id").alias("y"), "part", F.col("author_id").alias("a")).agg(F.count("*").alias("tf"))
    names = pairs.select("x", "y").unionByName(pairs.select("x", F.col("x").alias("y")).distinct())
    rows = names.join(tokens, "y").select("x", "y", "part", "a", "tf")

    def solve(key, pdf: pd.DataFrame) -> pd.DataFrame:
        x = key[0]
        ys, yi = np.unique(pdf["y"].to_numpy(), return_inverse=True)
        _, ai = np.unique(pdf["a"].to_numpy(), return_inverse=True)
        halves = np.zeros((2, len(ys), ai.max() + 1))
        np.add.at(halves, (pdf["part"].to_numpy(), yi, ai), pdf["tf"].to_numpy())
        others = ys != x
        if others.all() or not others.any():
            return pd.DataFrame({"x": [], "y": [], "score": []})
        own = halves.sum(0)[ys == x][0]
        return pd.DataFrame({"x": x, "y": ys[others], "score": block_scores(halves[:, others], own, in_training(ys[others]), gamma, c, kind, negatives)})

    return rows.groupBy("x").applyInPandas(solve, "x long, y long, score double")


def svm_score_rff(b: Bibliography, pairs: DataFrame, gamma: float = 1.0, dims: int = 256, features: int = 64, reg: float = 0.001) -> DataFrame:
    """(x, y, score): one machine for all blocks; the kernel is approximated by random cosine features.

    Coauthors are hashed into ``dims`` counts; the linear machine on the absolute
    differences of features is fitted by MLlib over the cluster.
    """
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.functions import array_to_vector

    r = np.random.default_rng(3)
    w, shift = r.normal(size=(dims, features)) * (2 * gamma) ** 0.5, r.uniform(0, 2 * np.pi, features)

    def cosines(column: pd.Series) -> pd.Series:
        z = (2 / features) ** 0.5 * np.cos(_unit(np.stack(column.to_numpy()).astype(float)) @ w + shift)
        return pd.Series(list(z))

    mapped = F.pandas_udf(cosines, "array<double>")
    held = train_test(b, ids_of(pairs)).select(F.col("author_id").alias("id"), "citation_id", "part")
    cells = coauthors_of(b, held).withColumn("d", F.pmod(F.xxhash64("author_id"), F.lit(dims)).cast("int"))

    def dense(rows: DataFrame, keys: list[str]) -> DataFrame:
        counted = rows.groupBy(*keys, "d").agg(F.count("*").cast("double").alias("n"))
        packed = counted.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("d", "n"))).alias("m"))  # at most ``dims`` entries
        full = F.transform(F.sequence(F.lit(0), F.lit(dims - 1)), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0.0)))
        return packed.select(*keys, mapped(full).alias("z"))

    diff = lambda p, q: array_to_vector(F.zip_with(p, q, lambda s, t: F.abs(s - t)))
    pairs, cells = write(pairs), write(cells.select("id", "part", "d"))  # read many times below
    half = write(dense(cells, ["id", "part"]))
    names = pairs.select(F.col("y").alias("id")).distinct()
    one = half.filter("part = 0").join(names, "id", "left_semi").select("id", F.col("z").alias("z0"))
    two = half.filter("part = 1").select(F.col("id").alias("id2"), F.col("z").alias("z1"))
    yes = one.join(two, F.col("id") == F.col("id2")).select(F.lit(1.0).alias("label"), diff("z0", "z1").alias("features"))
    wrong = pairs.groupBy("x").agg(F.min("y").alias("y"))
    no = pairs.join(wrong.select("x", F.col("y").alias("o")), "x").filter("y <> o").select(F.col("y").alias("id"), F.col("o").alias("id2")).distinct()
    no = no.join(one, "id").join(two, "id2").select(F.lit(0.0).alias("label"), diff("z0", "z1").alias("features"))
    examples = yes.unionByName(no).persist()  # read once an iteration, and let go of after the fit
    model = LinearSVC(regParam=reg, maxIter=30).fit(examples)
    examples.unpersist()
    whole = dense(cells, ["id"])
    test = pairs.join(whole.select(F.col("id").alias("x"), F.col("z").alias("zx")), "x").join(whole.select(F.col("id").alias("y"), F.col("z").alias("zy")), "y")
    from pyspark.ml.functions import vector_to_array

    raw = F.get(vector_to_array("rawPrediction"), F.lit(1))
    return model.transform(test.select("x", "y", diff("zx", "zy").alias("features"))).select("x", "y", (1 / (1 + F.exp(-raw))).alias("score"))
