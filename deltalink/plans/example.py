"""A small worked example of listings with four increments and a delete, in values of our own."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import normalize, similarity
from ..operators import blocking
from ..schema import LinkSpec

#: Batch, id, entity, name, house number, street, city, phone.
ROWS = [
    (0, 1, 1, "Harbor Tea", "11", "LINDEN AVE UNIT K", "PORT VALE", "5550101"),
    (0, 2, 1, "Harbor Tea", "11", "LINDEN AVE", "PORT VALE", "5550101"),
    (0, 3, 1, "Harbor Tea", "11", "Linden Ave", "Port Vale", "5550101"),
    (0, 4, 2, "Harbor Tea House", "72", "Linden Ave", "Port Vale", "5550101"),
    (0, 5, 3, "Harbor Tea House", "25", "Quarry Rd", "Port Vale", "5550102"),
    (0, 6, 3, "Harbor Tea", None, "Quarry Rd", "Port Vale", None),
    (0, 7, 4, "Harbor Tea House", "8", "Orchard Blvd", "Port Vale", "5550103"),
    (0, 8, 4, "Harbor Tea House", "8", "Orchard Blvd", "Port Vale", "5550103"),
    (0, 9, 5, "Harbor Tea House", "64", "Orchard Blvd", "Port Vale", "5550104"),
    (0, 10, 5, "Harbor Tea", "64", "Orchard Blvd", "Port Vale", None),
    (1, 11, 6, "Harbor Tea House", "90", "Spindle Ln", "Port Vale", "5550105"),
    (2, 12, 3, "Harbor Tea House", None, "Quarry Rd", "Port Vale", "5550102"),
    (2, 13, 3, "Harbor Tea", "25", "Quarry Rd", "Port Vale", "5550102"),
    (3, 14, 1, "Harbor Tea", "11", "Linden Ave Unit K", "Port Vale", "5550101"),
    (3, 15, 1, "Harbor Tea", "11", "Linden Ave Unit K", "Port Vale", "5550101"),
    (4, 16, 5, "Harbor Tea", "64", "Orchard Blvd", "Port Vale", "5550104"),
    (4, 17, 4, "Harbor Tea", "8", "Orchard Boulevard", "PV", "5550103"),
]
LEVELS = {5: 1_000_000, 4: 900_000, 3: 800_000}
FIELDS = ("name", "no", "street", "city", "phone")


def records(spark: SparkSession) -> DataFrame:
    """Cleaned: lower case, trimmed, Boulevard as Blvd; the city's short name stays another city."""
    raw = spark.createDataFrame(ROWS, "batch int, record_id long, gold_id long, name string, no string, street string, city string, phone string")
    return raw.select("batch", "record_id", "gold_id", *[normalize.clean(F.col(c)).alias(c) for c in FIELDS])


def spec() -> LinkSpec:
    """Two missing house numbers agree; missing phones never do. Three of five fields agree, so name, street or city blocks do."""
    blocks = tuple(blocking.key(F.col(c)) for c in ("name", "street", "city", "phone"))
    return LinkSpec("record_id", FIELDS, blocks, lambda p: p.withColumn("w", similarity.agreement(FIELDS, LEVELS, null_equal=("no",))), 800_000)
