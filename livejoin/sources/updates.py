"""Update streams cut from tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceStreamReader, InputPartition

from livejoin.plans.model import W
from livejoin.sources.tables import KEYS, table


def split(df: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
    """(base, update): four fifths of the keys, and the last fifth as inserts with the tenth whose key ends in 1
    as deletes from the base.  Tables without a key are all base and have no update."""
    key = KEYS.get(name)
    if key is None:
        return df, df.limit(0).withColumn(W, F.lit(1).cast("long"))
    late = F.pmod(F.col(key), F.lit(5)) == 0
    gone = F.pmod(F.col(key), F.lit(10)) == 1
    inserts = df.where(late).withColumn(W, F.lit(1).cast("long"))
    deletes = df.where(gone).withColumn(W, F.lit(-1).cast("long"))
    return df.where(~late), inserts.unionByName(deletes)


def base_sql(name: str) -> str:
    key = KEYS.get(name)
    return f"(SELECT * FROM {name} WHERE {key} % 5 <> 0)" if key else name


def final_sql(name: str) -> str:
    key = KEYS.get(name)
    return f"(SELECT * FROM {name} WHERE {key} % 10 <> 1)" if key else name


def micro_batches(tables: dict[str, DataFrame], parts: int) -> list[dict[str, DataFrame]]:
    """A stream that inserts all rows of the tables, interleaved by a hash of the row, as a list of updates."""
    own = lambda df: F.pmod(F.xxhash64(*df.columns), F.lit(parts))
    return [{name: df.where(own(df) == k).withColumn(W, F.lit(1).cast("long")) for name, df in tables.items()} for k in range(parts)]


def interleave(spark: SparkSession, sf_dir: str, names: list[str], order: str = "hash") -> DataFrame:
    """(seq, rel, op, row as JSON): all rows of the tables as one ordered stream of inserts.

    order: 'hash' mixes the tables by a hash of their rows, 'listed' takes them one after the other.
    """
    parts = []
    for k, name in enumerate(names):
        rows = table(spark, sf_dir, name).select(F.to_json(F.struct("*")).alias("row"))
        place = F.lit(k) if order == "listed" else F.lit(0)
        parts.append(rows.select(F.lit(name).alias("rel"), F.lit(1).cast("byte").alias("op"), "row", place.alias("__place"), F.xxhash64("row", F.lit(name)).alias("__h")))
    merged = parts[0]
    for p in parts[1:]:
        merged = merged.unionByName(p)
    return merged.select(F.struct("__place", "__h").alias("seq"), "rel", "op", "row")


class _Slice(InputPartition):
    def __init__(self, start: int, end: int) -> None:
        self.start, self.end = start, end


class _UpdateReader(DataSourceStreamReader):
    """Offsets count events; the events of an offset follow from it alone, so any batch can be read again."""

    def __init__(self, options) -> None:
        self.total, self.step = int(options.get("total", 1000)), int(options.get("perBatch", 100))
        self.relations = options.get("relations", "r,s").split(",")
        self.keys = int(options.get("keys", 20))
        self.at = 0

    def initialOffset(self) -> dict:
        return {"at": 0}

    def latestOffset(self) -> dict:
        self.at = min(self.at + self.step, self.total)
        return {"at": self.at}

    def partitions(self, start: dict, end: dict) -> list:
        self.at = max(self.at, end["at"])
        return [_Slice(a, min(a + 50, end["at"])) for a in range(start["at"], end["at"], 50)]

    def read(self, partition):
        for k in range(partition.start, partition.end):
            h = k * 2654435761 % 2**32
            yield k, self.relations[k % len(self.relations)], -1 if k % 10 == 9 and k >= 100 else 1, h % self.keys, (h >> 8) % 100

    def commit(self, end: dict) -> None:
        pass


class UpdateSource(DataSource):
    """A stream of generated updates to several relations: (seq, rel, op, key, value).

    options: total, perBatch, relations (comma-separated), keys.  Register with spark.dataSource.register.
    """

    @classmethod
    def name(cls) -> str:
        return "livejoin-updates"

    def schema(self) -> str:
        return "seq long, rel string, op int, key long, value long"

    def streamReader(self, schema) -> DataSourceStreamReader:
        return _UpdateReader(self.options)
