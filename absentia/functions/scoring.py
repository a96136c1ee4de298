"""Distance, text similarity and their blend, as columns and as NumPy twins.

Columns and twins do the same floating-point operations in the same order, so a rank counted on the driver
equals one counted by Spark, bit for bit.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROOT2 = 2.0**0.5


@dataclass(frozen=True)
class Space:
    """Bounding box of the objects and what a distance is divided by.

    norm "bbox": axes scaled by the box, divided by its diagonal (root 2); "raw_bbox": unscaled axes, divided
    by the box's diagonal; a number: unscaled axes, divided by it.
    """

    x0: float
    x1: float
    y0: float
    y1: float
    n: int
    norm: str | float = "bbox"

    @property
    def centre(self) -> tuple[float, float]:
        return (self.x0 + self.x1) / 2.0, (self.y0 + self.y1) / 2.0

    @property
    def scale(self) -> tuple[float, float, float]:
        """Divisors of the two axes and of the distance; none is 0."""
        if self.norm == "bbox":
            return (self.x1 - self.x0) or 1.0, (self.y1 - self.y0) or 1.0, ROOT2
        if self.norm == "raw_bbox":
            return 1.0, 1.0, float(np.sqrt((self.x1 - self.x0) ** 2 + (self.y1 - self.y0) ** 2)) or 1.0
        return 1.0, 1.0, float(self.norm) or 1.0


def space_of(objects: DataFrame, norm: str | float = "bbox") -> Space:
    """One pass of partial aggregates.  norm "diameter": the exact largest distance, from hull corners."""
    r = objects.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y"), F.count("*")).first()
    box = [float(v) if v is not None else 0.0 for v in r[:4]]
    if norm == "diameter":
        return Space(*box, r[4], diameter(objects))
    return Space(*box, r[4], norm)


def diameter(objects: DataFrame) -> float:
    """Largest distance of two points: tasks reduce their points to hull corners, the driver finishes on those."""

    def corners(frames):
        import pandas as pd

        held = np.zeros((0, 2))
        for f in frames:
            held = hull(np.concatenate([held, f[["x", "y"]].to_numpy(float)]))
        yield pd.DataFrame(held, columns=["x", "y"])

    pts = hull(objects.select("x", "y").where("x IS NOT NULL AND y IS NOT NULL").mapInPandas(corners, "x double, y double").toPandas().to_numpy(float))
    if len(pts) < 2:
        return 0.0
    d = pts[:, None, :] - pts[None, :, :]
    return float(np.sqrt((d * d).sum(2)).max())


def hull(points: np.ndarray) -> np.ndarray:
    """Corners of the convex hull (monotone chain)."""
    pts = np.unique(points, axis=0)
    if len(pts) < 3:
        return pts

    def chain(ps):
        out: list = []
        for p in ps:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) - (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]) <= 0:
                out.pop()
            out.append(p)
        return out[:-1]

    return np.array(chain(pts.tolist()) + chain(pts[::-1].tolist()))


def sdist(x: Column, y: Column, qx: float, qy: float, space: Space) -> Column:
    """Normalised distance of a point to the query point."""
    w, h, d = space.scale
    dx, dy = (x - F.lit(qx)) / F.lit(w), (y - F.lit(qy)) / F.lit(h)
    return F.sqrt(dx * dx + dy * dy) / F.lit(d)


def similarity(inter: Column, own: Column, asked: Column, model: str = "jaccard") -> Column:
    """Set similarity from the sizes of the intersection and of both sets; two empty sets: 0."""
    inter, own, asked = (c.cast("double") for c in (inter, own, asked))
    if model == "jaccard":
        return F.when(own + asked - inter > 0, inter / (own + asked - inter)).otherwise(F.lit(0.0))
    if model == "dice":
        return F.when(own + asked > 0, 2.0 * inter / (own + asked)).otherwise(F.lit(0.0))
    return F.when(own * asked > 0, inter / F.sqrt(own * asked)).otherwise(F.lit(0.0))


def tsim(doc: Column, keywords: list[str], model: str = "jaccard") -> Column:
    """Similarity of a keyword array (a set) to the asked keywords."""
    asked = F.array(*[F.lit(k) for k in keywords]).cast("array<string>")
    return similarity(F.size(F.array_intersect(doc, asked)), F.size(doc), F.lit(len(keywords)), model)


def blend(distance: Column, text: Column, alpha: float) -> Column:
    return F.lit(alpha) * (F.lit(1.0) - distance) + F.lit(1.0 - alpha) * text


def similarity_np(inter, own, asked, model: str = "jaccard"):
    inter, own, asked = (np.asarray(v, np.float64) for v in (inter, own, asked))
    if model == "jaccard":
        top, bottom = inter, own + asked - inter
    elif model == "dice":
        top, bottom = 2.0 * inter, own + asked
    else:
        top, bottom = inter, np.sqrt(own * asked)
    return np.where(bottom > 0, top / np.where(bottom > 0, bottom, 1.0), 0.0)


def blend_np(distance, text, alpha: float):
    return alpha * (1.0 - np.asarray(distance, np.float64)) + (1.0 - alpha) * np.asarray(text, np.float64)


def bits_np(masks) -> np.ndarray:
    return np.bitwise_count(np.asarray(masks, np.int64)).astype(np.int64)
