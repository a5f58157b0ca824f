"""Two-dimensional projection of vectors and how well it keeps labels apart."""

from __future__ import annotations

from pyspark.ml.feature import PCA
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# fixed values: label colours of the projection
COLOURS = {"lang1": "red", "lang2": "green", "lang3": "blue", "ne": "black", "other": "orange", "ambiguous": "purple", "mixed": "purple", "fw": "yellow", "unk": "yellow"}


def pca2(vectors: DataFrame, vec: str = "vec") -> DataFrame:
    """``vectors`` with x and y, the two leading components; each component's largest weight is made positive."""
    v = vectors.withColumn("__v", array_to_vector(F.col(vec).cast("array<double>")))
    model = PCA(k=2, inputCol="__v", outputCol="__p").fit(v)
    sign = [1.0 if (c := model.pc.toArray()[:, i])[abs(c).argmax()] > 0 else -1.0 for i in range(2)]
    p = vector_to_array("__p")
    return model.transform(v).select(*vectors.columns, (p[0] * sign[0]).alias("x"), (p[1] * sign[1]).alias("y"))


def coloured(points: DataFrame, label: str = "label") -> DataFrame:
    colour = F.create_map(*[F.lit(x) for kv in COLOURS.items() for x in kv])
    return points.withColumn("colour", colour[F.col(label)])


def separation(points: DataFrame, coords: list[F.Column], label: str = "label", key: str = "id") -> DataFrame:
    """label, n, own_nearest_share: points whose nearest label centroid is their own; ties go to the smaller label."""
    d = len(coords)
    base = points.select(F.col(key).alias("k"), F.col(label).alias("label"), *[c.cast("double").alias(f"x{i}") for i, c in enumerate(coords)])
    cent = base.groupBy("label").agg(*[F.avg(f"x{i}").alias(f"m{i}") for i in range(d)]).withColumnRenamed("label", "other")
    dist = sum(((F.col(f"x{i}") - F.col(f"m{i}")) ** 2 for i in range(1, d)), (F.col("x0") - F.col("m0")) ** 2)
    near = base.join(F.broadcast(cent), F.lit(True)).groupBy("k", "label").agg(F.min(F.struct(F.round(dist, 9).alias("d"), F.col("other"))).alias("best"))  # one centroid a label
    return near.groupBy("label").agg(F.count("*").alias("n"), F.avg((F.col("best.other") == F.col("label")).cast("double")).alias("own_nearest_share"))
