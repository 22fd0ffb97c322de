"""Ridge regression on binary word indicators, with the mean baseline.

Defined results: a document without a known word gets the intercept; null labels are left out of training; repeated
words of a document count once; repeated documents count as often as they come; no training rows are an error.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def indicators(bags: DataFrame, vocabulary: DataFrame, key: str = "doc_id") -> DataFrame:
    """key and term_id of the vocabulary words in each document."""
    return bags.join(vocabulary.select("term", "term_id"), "term").select(key, "term_id").distinct()


def mean_baseline(train: DataFrame, test: DataFrame, y: str, key: str = "doc_id") -> DataFrame:
    return test.select(key).crossJoin(F.broadcast(train.agg(F.avg(y).alias("predicted"))))


def fit(x: DataFrame, y: DataFrame, lam: float = 10.0, solver: str = "lbfgs", key: str = "doc_id", label: str = "y", size: int | None = None, limit: int = 5_000, rounds: int = 200) -> tuple[DataFrame, float]:
    """(term_id, beta) and intercept that minimise sum of squares + lam |beta|^2; the intercept is free.

    lbfgs: distributed, on sparse vectors; dual: exact, a matrix of documents by documents on the driver, the check
    of the others on at most ``limit`` documents; cg: conjugate gradients on long tables of the driver's size of vocabulary, executors
    doing the products.
    """
    spark = x.sparkSession
    if solver == "dual":
        return _dual(x, y, lam, key, label, limit)
    if solver == "cg":
        return _cg(x, y, lam, key, label, rounds)
    size = size or (x.agg(F.max("term_id")).first()[0] or 0) + 1
    docs = y.join(x.groupBy(key).agg(F.collect_set(F.col("term_id").cast("string")).alias("ids")), key, "left").withColumn("ids", F.coalesce("ids", F.array().cast("array<string>")))
    model = fit_vectors(vectors(docs, [str(i) for i in range(size)], "ids").withColumn("label", F.col(label).cast("double")), lam, rounds)
    return coefficients(spark, model)


def vectors(df: DataFrame, terms: list[str], words: str = "tokens", name: str = "features") -> DataFrame:
    """df with the sparse 0/1 vector of its words, made in the row by the library; ``terms`` are the vocabulary in the order of their ids."""
    from pyspark.ml.feature import CountVectorizerModel

    if not terms:
        terms = [""]
    return CountVectorizerModel.from_vocabulary(terms, inputCol=words, outputCol=name, binary=True).transform(df)


def fit_vectors(rows: DataFrame, lam: float = 10.0, rounds: int = 200, tol: float = 1e-10):
    """Linear model of (label, features) that minimises sum of squares + lam |beta|^2; distributed L-BFGS, the driver holds vectors of the vocabulary's size."""
    from pyspark.ml.regression import LinearRegression

    rows = rows.where("label is not null").select("label", "features").cache()
    stats = rows.agg(F.count("*").alias("n"), F.stddev_samp("label").alias("s")).first()
    # the library scales the label by its sample deviation, so its penalty is lam * deviation / rows
    penalty = lam * (stats["s"] or 0.0) / max(stats["n"], 1)
    model = LinearRegression(elasticNetParam=0.0, standardization=False, solver="l-bfgs", regParam=penalty, maxIter=rounds, tol=tol).fit(rows)
    rows.unpersist()
    return model


def coefficients(spark, model) -> tuple[DataFrame, float]:
    """(term_id, beta) and the intercept of a linear model."""
    beta = model.coefficients.toArray()
    table = pa.table({"term_id": pa.array(np.arange(len(beta)), pa.int32()), "beta": beta})
    return spark.createDataFrame(table), float(model.intercept)


def _dual(x, y, lam, key, label, limit):
    if y.limit(limit + 1).count() > limit:
        raise ValueError("too many documents for the dual form; use lbfgs")
    labels = y.select(key, F.col(label).cast("double").alias("y")).orderBy(key).toPandas()
    at = {k: i for i, k in enumerate(labels[key])}
    rows = x.join(y.select(key), key, "left_semi").toPandas()
    terms, column = np.unique(rows["term_id"], return_inverse=True)
    n, v = len(labels), len(terms)
    row = rows[key].map(at).to_numpy()
    matrix = np.zeros((n, v))
    matrix[row, column] = 1
    centre, target = matrix.mean(axis=0), labels["y"].to_numpy()
    matrix -= centre
    beta = matrix.T @ np.linalg.solve(matrix @ matrix.T + lam * np.eye(n), target - target.mean())
    spark = x.sparkSession
    return spark.createDataFrame([(int(t), float(b)) for t, b in zip(terms, beta, strict=True)], "term_id int, beta double"), float(target.mean() - centre @ beta)


def _cg(x, y, lam, key, label, rounds):
    """Normal equations by conjugate gradients: each round is one join to predict and one to gather, no matrix is built."""
    spark = x.sparkSession
    x = x.join(y.select(key), key, "left_semi").select(key, "term_id").persist()
    y = y.select(key, F.col(label).cast("double").alias("y")).persist()
    n, mean = y.agg(F.count("*"), F.avg("y")).first()
    share = x.groupBy("term_id").agg((F.count("*") / n).alias("c")).orderBy("term_id").toPandas()
    ids, c = share["term_id"].to_numpy(), share["c"].to_numpy()

    def gather(values: DataFrame) -> np.ndarray:
        """Centred X' times a column of documents (key, r)."""
        total = values.agg(F.sum("r")).first()[0]
        sums = x.join(values, key).groupBy("term_id").agg(F.sum("r").alias("s")).toPandas().set_index("term_id")["s"]
        return sums.reindex(ids).fillna(0).to_numpy() - c * total

    def apply(vector: np.ndarray) -> np.ndarray:
        table = F.broadcast(spark.createDataFrame(list(zip(ids.tolist(), vector.tolist(), strict=True)), "term_id int, v double"))
        raw = y.select(key).join(x.join(table, "term_id").groupBy(key).agg(F.sum("v").alias("p")), key, "left").select(key, (F.coalesce("p", F.lit(0.0)) - float(c @ vector)).alias("r"))
        return gather(raw) + lam * vector

    b = gather(y.select(key, (F.col("y") - mean).alias("r")))
    beta, r = np.zeros(len(ids)), b.copy()
    p, size = r.copy(), float(r @ r)
    first = size
    for _ in range(rounds):
        if size <= 1e-16 * first:
            break
        q = apply(p)
        step = size / float(p @ q)
        beta += step * p
        r -= step * q
        new = float(r @ r)
        p, size = r + (new / size) * p, new
    return spark.createDataFrame([(int(t), float(v)) for t, v in zip(ids, beta, strict=True)], "term_id int, beta double"), float(mean - c @ beta)


def predict(x: DataFrame, docs: DataFrame, beta: DataFrame, intercept: float, key: str = "doc_id") -> DataFrame:
    """key and predicted (unrounded) of every document of ``docs``; documents without a known word get the intercept."""
    sums = x.join(beta, "term_id").groupBy(key).agg(F.sum("beta").alias("s"))
    return docs.select(key).join(sums, key, "left").select(key, (F.lit(intercept) + F.coalesce("s", F.lit(0.0))).alias("predicted"))


def dense_fit(df: DataFrame, vector: str, label: str, lam: float) -> tuple[np.ndarray, float]:
    """Exact ridge on a dense design of few columns, by sums of products that each task adds up alone."""
    def run(batches):
        total = None
        for batch in batches:
            if not batch.num_rows:
                continue
            a = np.array(batch.column(0).to_pylist(), float)
            z = np.column_stack([a, np.ones(len(a)), batch.column(1).to_numpy(zero_copy_only=False).astype(float)])
            total = z.T @ z if total is None else total + z.T @ z
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([total.ravel().tolist()], pa.list_(pa.float64()))], ["m"])

    parts = df.select(vector, F.col(label).cast("double")).mapInArrow(run, "m array<double>")
    flat = parts.select(F.posexplode("m").alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).orderBy("i").toPandas()["v"].to_numpy()
    d = int(round(len(flat) ** 0.5)) - 2
    m = flat.reshape(d + 2, d + 2)
    n, sx, sy = m[d, d], m[:d, d], m[d, d + 1]
    xx = m[:d, :d] - np.outer(sx, sx) / n
    xy = m[:d, d + 1] - sx * sy / n
    beta = np.linalg.solve(xx + lam * np.eye(d), xy)
    return beta, float(sy / n - sx @ beta / n)
