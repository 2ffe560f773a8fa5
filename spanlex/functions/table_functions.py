"""Extraction as a function of SQL."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..operators.kernel import Batch, Kernel, MemoryIndex
from ..session import ship
from .bounds import Bounds, Tau

SPAN = "p int, l int, entity_id long, derived_id long, overlap int, union_size int, score double, span_text string"


def register_extract(spark: SparkSession, index: MemoryIndex, name: str = "extract_mentions", strategy: str = "deferred", max_window: int | None = None) -> None:
    """SQL gets the table function name(tokens, hashes, tau): the mentions of one document, e.g.
    SELECT m.* FROM docs, LATERAL extract_mentions(tokens, transform(tokens, t -> xxhash64(t)), '0.8') m.
    Null tokens, hashes or a null tau give no rows."""
    ship(spark)
    sent = spark.sparkContext.broadcast(index)

    class Extract:
        def __init__(self) -> None:
            self.kernels: dict[str, Kernel] = {}

        def eval(self, tokens: list, hashes: list, tau: str) -> Iterator[tuple]:
            if tokens is None or hashes is None or tau is None:
                return
            if tau not in self.kernels:
                self.kernels[tau] = Kernel(sent.value, Bounds(Tau.parse(tau)), strategy, max_window)
            kernel = self.kernels[tau]
            found = kernel.mentions(Batch(kernel.index, np.array(hashes, np.int64), np.array([0, len(hashes)])))
            for p, l, *rest in zip(*(x.tolist() for x in found), strict=True):
                yield p, l, *rest, " ".join(tokens[p : p + l])

    spark.udtf.register(name, udtf(Extract, returnType=SPAN))
