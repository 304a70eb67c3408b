"""Connected components of a graph given by its links: contraction inside tasks, and star rounds while that doesn't suffice."""

from __future__ import annotations

import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, lean, written

#: Links that a task contracts at once, and nodes that it keeps from one lot to the next.
MOST_LOCAL = 1_000_000


def local_stars(hi: np.ndarray, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node of its component) for these links alone, each node but the least ones once."""
    nodes, at = np.unique(np.concatenate([hi, lo]), return_inverse=True)
    a, b = at[: len(hi)], at[len(hi) :]
    root = np.arange(len(nodes))
    while True:
        x, y = root[a], root[b]
        apart = x != y
        if not apart.any():
            break
        np.minimum.at(root, np.maximum(x, y)[apart], np.minimum(x, y)[apart])
        while (root != (up := root[root])).any():
            root = up
    moved = root != np.arange(len(nodes))
    return nodes[moved], nodes[root[moved]]


def contracted(links: DataFrame, most: int = MOST_LOCAL) -> DataFrame:
    """hi, lo, forest: the links as stars. Stars of one forest don't touch; a task makes one forest unless its nodes are over `most`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def stars() -> tuple[np.ndarray, np.ndarray]:
            found = local_stars(*(np.concatenate(x) for x in zip(*held)))
            held[:] = [found]
            return found

        def forest(hi: np.ndarray, lo: np.ndarray) -> pa.RecordBatch:
            name = int.from_bytes(os.urandom(7))
            return pa.RecordBatch.from_arrays([pa.array(hi), pa.array(lo), pa.array(np.full(len(hi), name))], ["hi", "lo", "forest"])

        for b in batches:
            x, y = b.column(0).to_numpy(), b.column(1).to_numpy()
            held.append((np.maximum(x, y), np.minimum(x, y)))
            if sum(len(x[0]) for x in held) > 2 * most:
                hi, lo = stars()
                if len(hi) > most:
                    yield forest(hi, lo)
                    held.clear()
        if held:
            yield forest(*stars())

    return links.mapInArrow(lean(run), "hi long, lo long, forest long")


def _star_round(stars: DataFrame) -> DataFrame:
    """Hangs every node's larger neighbours on its least one, then every node's smaller ones and itself on the least of these."""
    both = stars.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(stars.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    large = written(both.join(least, "u").where("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct(), "links")
    joined = large.join(large.groupBy("hi").agg(F.min("lo").alias("m")), "hi")
    small = joined.select("hi", F.col("m").alias("lo")).unionByName(joined.where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))).distinct()
    new = written(small, "links")
    forget(large)
    return new


def components(links: DataFrame, most: int = MOST_LOCAL) -> DataFrame:
    """links: columns a, b (long). Returns node, label for every node that has a link: the least node that it reaches.

    Each task contracts the links that it reads to stars of its own and the stars are written; the next scan packs these smaller
    files into fewer splits, and so on while the stars get clearly fewer. Once one forest is left it is the answer. A graph whose stars
    stay over that goes on by rounds of hanging nodes on their least neighbours, counted with map-side partials and joined, never
    gathered; each round shortens every path, so they end by themselves, and a round that changes nothing is the answer too.
    Tables of past steps are deleted. Loops and repeated links are dropped.
    """
    stars = written(contracted(links.where("a <> b").select("a", "b"), most), "links")
    n, forests = _size(stars)
    while forests > 1:
        new = written(contracted(stars.select("hi", "lo"), most), "links")
        forget(stars)
        stars, before, (n, forests) = new, n, _size(new)
        if forests > 1 and 4 * n > 3 * before:
            mark = None
            while mark != (mark := _mark(stars)):
                new = _star_round(stars)
                forget(stars)
                stars = new
            break
    return stars.select(F.col("hi").alias("node"), F.col("lo").alias("label")).unionByName(stars.select(F.col("lo").alias("node"), F.col("lo").alias("label")).distinct())


def _size(stars: DataFrame) -> tuple[int, int]:
    """Links, and 1 if all are of one forest, else 2. Forests have random names."""
    row = stars.agg(F.count("*"), F.min("forest"), F.max("forest")).first()
    return row[0], 1 if row[1] == row[2] else 2


def _mark(links: DataFrame) -> tuple[int, int]:
    row = links.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
    return row[0], int(row[1] or 0)
