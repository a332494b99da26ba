"""Bounded samples of labelled texts for the classifiers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def one_text_each(found: DataFrame) -> list:
    """The rows of found(doc_id, text, and a label), one for each id and label: of several texts under one id the smallest counts."""
    own = [c for c in found.columns if c != "text"]
    return sorted(found.groupBy(*own).agg(F.min("text").alias("text")).collect(), key=lambda r: tuple(r[c] for c in own))


def labelled_texts(docs: DataFrame, labels: DataFrame, label_col: str, usable: Column, texts_a_class: int) -> list:
    """Rows (doc_id, y, text): at most texts_a_class rows of each label 0 and 1, those of the smallest hash of the id.

    Ids are chosen on the labels alone, each label by a limit that every task applies to its own rows first, so only chosen texts leave the executors and
    no task holds a class. A label that repeats takes a place each time. Null ids, labels and texts are left out; an id with both labels counts once for each, one with several texts by its smallest.
    """
    named = labels.filter(usable & F.col("doc_id").isNotNull() & F.col(label_col).isin(0, 1)).select("doc_id", F.col(label_col).cast("int").alias("y"))
    first = lambda y: named.filter(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(texts_a_class).distinct()
    chosen = first(0).unionByName(first(1))
    return one_text_each(docs.filter("text is not null").select("doc_id", "text").join(F.broadcast(chosen), "doc_id"))  # 2 * texts_a_class rows at most


def crc_fold(id_col: str, folds: int) -> Column:
    """crc32 of the id as text, modulo folds."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(folds))


def platt(margin: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None, steps: int = 100) -> tuple[float, float]:
    """(slope, offset) of the logistic curve of y on margin, by damped Newton steps with smoothed targets."""
    n1, n0 = float((y == 1).sum()), float((y == 0).sum())
    t = np.where(y == 1, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    weight = np.ones(len(y)) if weight is None else weight
    a, b = 1.0, 0.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a * margin + b, -30, 30)))
        w, g = weight * np.maximum(p * (1 - p), 1e-9), weight * (p - t)
        h = np.array([[(w * margin * margin).sum() + 1e-6, (w * margin).sum()], [(w * margin).sum(), w.sum() + 1e-6]])
        step = np.linalg.solve(h, [(g * margin).sum(), g.sum()])
        step *= min(1.0, 1 / (np.abs(step).max() + 1e-12))
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-7:
            break
    return max(a, 1e-3), b
