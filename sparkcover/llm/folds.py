"""The held-out rule that the learning operators share."""

from pyspark.sql import Column
from pyspark.sql import functions as F


def remainder(key: str) -> Column:
    """crc32 of the id as text, modulo 3; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % 3
