"""Toxicity: a classifier from confirmed toxic examples and unlabelled text (see pu_learning).

Labels of clean documents are not used. The threshold is not the model's own zero: it is moved, over the
scores of all rows of the training folds, to the widest gap near the rank that the estimated prior names.

Defined cases are those of pu_learning: empty and null texts are scored, repeated rows each for itself,
and extra columns, of any name, are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from pagestream.llm.pu_learning import Model, Sample, fitted, score_documents

THRESHOLD = 0.5


def fit(docs: DataFrame, labels: DataFrame, sample: Sample = Sample()) -> Model:
    return fitted(docs, labels, "toxic", THRESHOLD, sample)


def score_toxicity(docs: DataFrame, labels: DataFrame, sample: Sample = Sample()) -> DataFrame:
    """doc_id, held_out, score, predicted of every document."""
    return score_documents(docs, fit(docs, labels, sample), THRESHOLD)
