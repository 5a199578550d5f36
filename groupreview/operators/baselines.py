"""Baselines: naive Bayes, K-means, agglomerative clustering, keyword review."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def word_tokens(text: str):
    return F.filter(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), r"[^a-z]+"), lambda x: x != "")


def naive_bayes_one_vs_rest(train: DataFrame, test: DataFrame, gold: DataFrame, text: str = "body", id_col: str = "msg_id", alpha: float = 1.0) -> DataFrame:
    """(id, concept, score, predicted): multinomial naive Bayes of each concept against all
    other training mails merged, as sums of smoothed log odds of token counts. gold holds
    (id, concept) of the training mails."""
    counts = lambda df: df.select(id_col, F.explode(word_tokens(text)).alias("token")).groupBy(id_col, "token").agg(F.count("*").alias("tf"))
    seen = counts(train)
    concepts = gold.select("concept").distinct()  # a handful
    n = train.agg(F.count("*").alias("n_docs"))
    labelled = seen.join(gold.select(id_col, "concept"), id_col)
    inside = labelled.groupBy("concept", "token").agg(F.sum("tf").alias("tf_in"))
    overall = seen.groupBy("token").agg(F.sum("tf").alias("tf_all"))
    totals = overall.agg(F.sum("tf_all").alias("t_all"), F.count("*").alias("v"))
    sizes = inside.groupBy("concept").agg(F.sum("tf_in").alias("t_in"))
    docs = gold.join(train.select(id_col), id_col, "left_semi").groupBy("concept").agg(F.count("*").alias("d_in"))
    prior = concepts.join(docs, "concept").crossJoin(n).select("concept", (F.log(F.col("d_in") + alpha) - F.log(F.col("n_docs") - F.col("d_in") + alpha)).alias("prior"))
    model = overall.crossJoin(F.broadcast(sizes)).crossJoin(totals).join(inside, ["concept", "token"], "left")  # tokens by a handful of concepts
    tf_in = F.coalesce("tf_in", F.lit(0))
    weight = (F.log(tf_in + alpha) - F.log(F.col("t_in") + alpha * F.col("v"))) - (F.log(F.col("tf_all") - tf_in + alpha) - F.log(F.col("t_all") - F.col("t_in") + alpha * F.col("v")))
    model = model.select("concept", "token", weight.alias("w"))
    sums = counts(test).join(model, "token").groupBy(id_col, "concept").agg(F.sum(F.col("tf") * F.col("w")).alias("s"))
    every = test.select(id_col).crossJoin(F.broadcast(prior))  # one row per mail and concept is the answer
    out = every.join(sums, [id_col, "concept"], "left").withColumn("score", F.col("prior") + F.coalesce("s", F.lit(0.0)))
    return out.select(id_col, "concept", "score", (F.col("score") > 0).alias("predicted"))


def naive_bayes_ml(train: DataFrame, test: DataFrame, concept_ids: DataFrame, text: str = "body", id_col: str = "msg_id"):
    """The same model for one concept with the ML library; concept_ids (id) of the class."""
    from pyspark.ml.classification import NaiveBayes
    from pyspark.ml.feature import CountVectorizer

    marked = train.join(concept_ids.select(id_col, F.lit(1.0).alias("label")), id_col, "left").fillna(0.0, ["label"]).withColumn("tokens", word_tokens(text))
    vectors = CountVectorizer(inputCol="tokens", outputCol="features").fit(marked)
    model = NaiveBayes(modelType="multinomial", smoothing=1.0).fit(vectors.transform(marked))
    return model.transform(vectors.transform(test.withColumn("tokens", word_tokens(text)))).select(id_col, (F.col("prediction") == 1).alias("predicted"))


def kmeans_groups(df: DataFrame, k: int, seed: int = 7, features: str = "embedding", id_col: str = "vec_id") -> DataFrame:
    """(leader_id, id) of K-means clusters of dense arrays."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = df.select(id_col, array_to_vector(F.col(features).cast("array<double>")).alias("features"))
    return KMeans(k=k, seed=seed, maxIter=20).fit(rows).transform(rows).select(F.col("prediction").cast("long").alias("leader_id"), id_col)


def agglomerate(sigs: np.ndarray, cut: float, linkage: str = "average") -> np.ndarray:
    """Labels by merging the closest clusters while their distance is at most cut; the
    distance of two rows is their share of unequal positions. In memory, quadratic."""
    n = len(sigs)
    dist = (sigs[:, None, :] != sigs[None, :, :]).mean(axis=2)
    np.fill_diagonal(dist, np.inf)
    size, label, live = np.ones(n), np.arange(n), np.ones(n, bool)
    while live.sum() > 1:
        a, b = np.unravel_index(int(dist.argmin()), dist.shape)
        if dist[a, b] > cut:
            break
        a, b = min(a, b), max(a, b)
        if linkage == "single":
            row = np.minimum(dist[a], dist[b])
        elif linkage == "complete":
            row = np.where(np.isinf(dist[a]) | np.isinf(dist[b]), np.inf, np.maximum(dist[a], dist[b]))
        else:
            row = (size[a] * dist[a] + size[b] * dist[b]) / (size[a] + size[b])
        dist[a], dist[:, a] = row, row
        dist[a, a] = np.inf
        dist[b], dist[:, b] = np.inf, np.inf
        size[a] += size[b]
        live[b] = False
        label[label == b] = a
    return label


def hac_groups(sigs: DataFrame, cut: float = 0.5, linkage: str = "average", max_rows: int = 5000, id_col: str = "msg_id") -> DataFrame:
    """(leader_id, id): agglomerative clustering of all signatures in one task. The method
    needs the whole distance matrix; more than max_rows documents are refused."""
    n = sigs.count()
    if n > max_rows:
        raise ValueError(f"agglomerative clustering holds n x n distances: {n} documents are more than {max_rows}")

    def f(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(id_col)
        labels = agglomerate(np.array(pdf["sigs"].tolist()), cut, linkage)
        return pd.DataFrame({"leader_id": pdf[id_col].to_numpy()[labels], id_col: pdf[id_col]})

    return sigs.filter("sigs IS NOT NULL").withColumn("all", F.lit(0)).groupBy("all").applyInPandas(f, f"leader_id long, {id_col} long")


def inverted_index(df: DataFrame, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(term, id, tf) of lower-case words of letters and digits."""
    terms = F.filter(F.split(F.lower(F.col(text)), r"[^a-z0-9]+"), lambda x: x != "")
    return df.select(id_col, F.explode(terms).alias("term")).groupBy("term", id_col).agg(F.count("*").alias("tf"))


def keyword_candidates(index: DataFrame, any_of: list[str], none_of: list[str] = (), id_col: str = "doc_id") -> DataFrame:
    """Ids that a Boolean keyword review would read one by one."""
    hit = index.filter(F.col("term").isin(list(any_of))).select(id_col).distinct()
    if none_of:
        hit = hit.join(index.filter(F.col("term").isin(list(none_of))).select(id_col), id_col, "left_anti")
    return hit
