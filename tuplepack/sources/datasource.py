"""The codes of an archive as a Spark data source.

``load_codes`` registers the source, fills in the options that its readers need and loads it. Each data
file is a partition, decoded where it is read.
"""

from __future__ import annotations

import gzip
import json

import pyarrow as pa
import pyarrow.fs
import pyarrow.parquet as pq
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from tuplepack.plans import archive, files


class _File(InputPartition):
    def __init__(self, name: str):
        self.name = name


class CodesReader(DataSourceReader):
    """The codes ``x_*`` of an archive's files, decoded by the integer decoder."""

    def __init__(self, schema: StructType, options: dict):
        self.names = [f.name for f in schema.fields]
        self.files = json.loads(options["files"])
        self.manifest = options["manifest"]
        self.decoder = bytes.fromhex(options["decoder"])

    def partitions(self):
        return [_File(n) for n in self.files]

    def read(self, partition):
        from tuplepack.model.fixedpoint import FixedModel
        from tuplepack.plans.plan import TablePlan

        m = json.loads(self.manifest)
        plan = TablePlan.from_json(json.dumps(m["plan"]))
        model = FixedModel.from_bytes(self.decoder)
        opt = archive.Options(m["layout"], m["categories"], tolerance=m["tolerance"])
        wanted = [int(n[2:]) for n in self.names]
        reader = archive.BlockReader(archive.Archive("", plan, model, opt), wanted)
        fs, name = pa.fs.FileSystem.from_uri(partition.name)
        with fs.open_input_file(name) as f:
            p = pq.ParquetFile(f)
            cols = [c for c in reader.columns(set(p.schema_arrow.names)) if c != "row_id"]
            for b in p.iter_batches(batch_size=1, columns=["n", *cols]):
                for row in b.to_pylist():
                    x = reader.codes(row["n"], {c: row[c] for c in cols})[1]
                    yield pa.RecordBatch.from_arrays([pa.array(x[j]) for j in wanted], names=self.names)


class TuplepackSource(DataSource):
    """Codes of an archive; ``register`` and ``load_codes`` fill in what readers need."""

    @classmethod
    def name(cls):
        return "tuplepack"

    def schema(self):
        return ", ".join(f"x_{i} long" for i in json.loads(self.options["wanted"]))

    def reader(self, schema):
        return CodesReader(schema, self.options)


def load_codes(spark: SparkSession, path: str, columns: list[str]):
    """The codes of some modelled columns through the data source API."""
    spark.dataSource.register(TuplepackSource)
    a = archive.open_archive(spark, path)
    wanted = [i for i, p in enumerate(a.plan.modelled) if p.name in columns]
    data = [n for n in files.sizes(spark, f"{path}/data") if n.endswith(".parquet")]
    r = spark.read.format("tuplepack").option("wanted", json.dumps(wanted)).option("files", json.dumps(data))
    r = r.option("manifest", gzip.decompress(files.get(spark, f"{path}/{archive.MANIFEST}")).decode()).option("decoder", files.get(spark, f"{path}/decoder.bin").hex())
    return r.load(), a
