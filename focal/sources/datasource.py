"""A Python data source over a stored box index: one partition per leaf, pruned by pushed bounds."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.box_index import BoxIndex


class LeafPartition(InputPartition):
    def __init__(self, leaf: int, rows: list):
        self.leaf, self.rows = leaf, rows


class LeafReader(DataSourceReader):
    """The directory (leaf, lo.., hi..) is carried by the options; filters on c1.. skip whole leaves."""

    def __init__(self, options: dict):
        import json

        self.directory = json.loads(options["directory"])
        self.pruned = list(self.directory)

    def pushFilters(self, filters):
        for f in filters:
            name, kind = ".".join(f.attribute) if hasattr(f, "attribute") else "", type(f).__name__
            if name.startswith("c") and name[1:].isdigit() and hasattr(f, "value"):
                lo, hi = f"lo{name[1:]}", f"hi{name[1:]}"
                if kind in ("GreaterThan", "GreaterThanOrEqual"):
                    self.pruned = [d for d in self.pruned if d[hi] >= f.value]
                elif kind in ("LessThan", "LessThanOrEqual"):
                    self.pruned = [d for d in self.pruned if d[lo] <= f.value]
            yield f  # Spark applies the exact filter afterwards

    def partitions(self):
        return [LeafPartition(d["leaf"], d["rows"]) for d in self.pruned]

    def read(self, partition):
        for row in partition.rows:
            yield (partition.leaf, *row)


class FocalIndexSource(DataSource):
    """format("focal_index"): for small indexes that travel with the plan; large ones are read as Parquet by leaf."""

    @classmethod
    def name(cls) -> str:
        return "focal_index"

    def schema(self) -> str:
        return self.options["schema"]

    def reader(self, schema) -> DataSourceReader:
        return LeafReader(self.options)


def open_index(spark: SparkSession, index: BoxIndex, limit: int = 100_000) -> DataFrame:
    """leaf, oid, c1..cm through the data source; refuses indexes of more than limit entries."""
    import json

    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(FocalIndexSource)
    rows = index.entries.select("leaf", "oid", *index.names).limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError("this index is read as Parquet: spark.read.parquet(path)")
    held: dict[int, list] = {}
    for r in rows:
        held.setdefault(r["leaf"], []).append([r["oid"], *(r[c] for c in index.names)])
    directory = []
    for leaf, part in sorted(held.items()):
        box = {f"{p}{j + 1}": f(x[j + 1] for x in part) for j in range(len(index.names)) for f, p in ((min, "lo"), (max, "hi"))}
        directory.append({"leaf": leaf, "rows": part} | box)
    kind = dict(index.entries.dtypes)["oid"]
    schema = f"leaf bigint, oid {kind}, " + ", ".join(f"{c} double" for c in index.names)
    return spark.read.format("focal_index").option("schema", schema).option("directory", json.dumps(directory)).load()
