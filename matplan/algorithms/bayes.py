"""Naive Bayes text classification: multinomial and complement, by products of sparse matrices (term counts in CELL form)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..matrix import Matrix
from ..sources.io import keep


def term_counts(df: DataFrame, id_col: str, text_col: str, min_df: int = 1, written: bool = True) -> DataFrame:
    """(doc, term, tf): lower-cased words of ASCII letters only. `written`: texts are split once, into a table."""
    words = df.select(F.col(id_col).alias("doc"), F.explode(F.split(F.lower(F.col(text_col)), r"[ \t\n\r]+")).alias("term")).where("term rlike '^[a-z]+$'")
    out = words.groupBy("doc", "term").agg(F.count("*").cast("double").alias("tf"))
    if min_df > 1:
        out = out.join(out.groupBy("term").count().where(F.col("count") >= min_df).select("term"), "term", "left_semi")
    return keep(out, "term-counts") if written else out


def tfidf(counts: DataFrame) -> DataFrame:
    """tf * ln(documents / documents with the term)."""
    docs = counts.select("doc").distinct().count()
    df = counts.groupBy("term").agg(F.count("*").alias("df"))
    return counts.join(df, "term").select("doc", "term", (F.col("tf") * F.log(F.lit(float(docs)) / F.col("df"))).alias("tf"))


def class_sums(counts: DataFrame, labels: DataFrame) -> DataFrame:
    """(label, term, t): the class indicators' cross product with the sparse term matrix."""
    classes = Matrix.from_cells(labels.select(F.col("doc").alias("i"), F.col("label").alias("j"), F.lit(1.0).alias("v")))
    terms = Matrix.from_cells(counts.select(F.col("doc").alias("i"), F.col("term").alias("j"), F.col("tf").alias("v")))
    return (classes.T @ terms).cells().select(F.col("i").alias("label"), F.col("j").alias("term"), F.col("v").alias("t"))


def fit(counts: DataFrame, labels: DataFrame, alpha: float = 1.0, variant: str = "multinomial", weight_norm: bool = False) -> tuple[DataFrame, DataFrame]:
    """Weights (label, term, w) of the terms seen with any class, and priors (label, prior). `labels`: (doc, label), a row
    per document; `counts` is read twice, so give a written table (`term_counts` with `written`).

    Every class has a weight of every such term: what it never had counts as zero before smoothing."""
    per = keep(class_sums(counts, labels), "class-sums")
    classes = labels.groupBy("label").agg(F.count("*").alias("n"))
    terms = per.select("term").distinct()
    size = terms.count()
    prior = classes.select("label", F.log(F.col("n") / F.sum("n").over(Window.partitionBy())).alias("prior"))  # a row per class
    grid = terms.crossJoin(F.broadcast(classes.select("label")))
    full = grid.join(per, ["label", "term"], "left").withColumn("t", F.coalesce("t", F.lit(0.0)))
    if variant == "complement":
        full = full.withColumn("t", F.sum("t").over(Window.partitionBy("term")) - F.col("t"))
    full = keep(full, "class-grid")
    total = full.groupBy("label").agg(F.sum("t").alias("total"))
    w = full.join(F.broadcast(total), "label").select("label", "term", F.log((F.col("t") + alpha) / (F.col("total") + alpha * size)).alias("w"))
    if weight_norm:
        norm = w.groupBy("label").agg(F.sum(F.abs("w")).alias("z"))
        w = w.join(F.broadcast(norm), "label").select("label", "term", (F.col("w") / F.col("z")).alias("w"))
    return w, prior


def predict(counts: DataFrame, model: tuple[DataFrame, DataFrame], docs: DataFrame, variant: str = "multinomial") -> DataFrame:
    """(doc, label) for every row of `docs` (doc): the best class, the least label on ties. Terms never seen are skipped;
    a document with none that was has the class of the greatest prior. Scores are the term matrix's product with the weights."""
    w, prior = model
    terms = Matrix.from_cells(counts.join(docs, "doc", "left_semi").select(F.col("doc").alias("i"), F.col("term").alias("j"), F.col("tf").alias("v")))
    weights = Matrix.from_cells(w.select(F.col("term").alias("i"), F.col("label").alias("j"), F.col("w").alias("v")))
    s = (terms @ weights).cells().select(F.col("i").alias("doc"), F.col("j").alias("label"), F.col("v").alias("s"))
    if variant == "complement":
        s = s.withColumn("s", -F.col("s"))
    else:
        s = s.join(F.broadcast(prior), "label").select("doc", "label", (F.col("s") + F.col("prior")).alias("s"))
    best = F.min(F.struct((-F.round("s", 6)).alias("cost"), "label"))["label"].alias("label")
    usual = prior.agg(F.min(F.struct((-F.round("prior", 6)).alias("cost"), "label"))["label"].alias("usual"))
    found = s.groupBy("doc").agg(best)
    return docs.join(found, "doc", "left").crossJoin(F.broadcast(usual)).select("doc", F.coalesce("label", "usual").alias("label"))


def confusion(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """(truth, predicted, n); both inputs are (doc, label)."""
    return truth.select("doc", F.col("label").alias("truth")).join(pred.select("doc", F.col("label").alias("predicted")), "doc").groupBy("truth", "predicted").agg(F.count("*").alias("n"))


def accuracy(conf: DataFrame) -> DataFrame:
    """(truth, recall) and, in the row of null truth, the accuracy."""
    right = F.sum(F.when(F.col("truth") == F.col("predicted"), F.col("n")).otherwise(0)) / F.sum("n")
    return conf.rollup("truth").agg(right.alias("recall"))
