"""The ladder index: one wide row for each point, one column group for each rung, rows clustered by list."""

from __future__ import annotations

import io
import json
import time
from dataclasses import asdict, dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hyperladder.functions import kernels
from hyperladder.functions.theory import encode_work, storage_bytes
from hyperladder.operators.params import IndexParams
from hyperladder.operators.scan import matrix
from hyperladder.sources.scratch import settled


#: Bytes that a file of the index should hold, about.
FILE_BYTES = 128 << 20


def schema(params: IndexParams, vec: T.DataType | None = None) -> T.StructType:
    """Columns of the index; ``vec`` is the type of the raw vectors where they are kept."""
    fields = [T.StructField("id", T.LongType()), T.StructField("cell", T.IntegerType()), T.StructField("rho0", T.FloatType())]
    for level in range(1, params.levels + 1):
        fields += [T.StructField(f"q{level}", T.BinaryType()), T.StructField(f"gain{level}", T.FloatType()), T.StructField(f"rho{level}", T.FloatType()), T.StructField(f"h{level}", T.BinaryType())]
    return T.StructType([*fields, *([T.StructField("vec", vec)] if vec is not None else [])])


def hash_ordered(df: DataFrame, n: int, total: int | None = None) -> np.ndarray:
    """``n`` vectors by order of hash of the id: the same however the rows are partitioned.

    A cut on the hash, from the number of rows, comes first, so that tasks hand on about ``n`` vectors together and not ``n`` each.
    """
    rows, total = df.select("id", "vec", F.xxhash64("id", F.lit(9)).alias("_h")), df.count() if total is None else total
    if total > 2 * n:  # 8 standard deviations above n, so that fewer than n below the cut is out of the question
        share = min(1.0, (n + 8 * n**0.5 + 64) / total)
        rows = rows.where(F.col("_h") <= F.lit(int(-(1 << 63) + share * ((1 << 64) - 1))))
    rows = rows.orderBy("_h", "id").limit(n).drop("_h").toArrow()
    return matrix(rows.column("vec").combine_chunks()) if rows.num_rows else np.zeros((0, 0))


def rung_columns(levels: range, hashes: range = range(0)) -> list[str]:
    out = ["id", "cell", "rho0"]
    for level in levels:
        out += [f"q{level}", f"gain{level}", f"rho{level}"]
    return out + [f"h{level}" for level in hashes]


def arrays(batch: pa.RecordBatch, params: IndexParams) -> dict[str, np.ndarray]:
    """Index columns of an Arrow batch as the kernels want them."""
    out = {}
    for name, column in zip(batch.schema.names, batch.columns, strict=True):
        if name[0] in "qh" and name[1:].isdigit():
            raw = np.frombuffer(column.buffers()[2], np.uint8) if len(column) else np.zeros(0, np.uint8)
            offsets = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
            raw = raw[offsets[0] : offsets[-1]] if len(column) else raw
            width = int(offsets[1] - offsets[0]) if len(column) else 0
            table = raw.reshape(len(column), width)
            out[name] = table if name[0] == "q" else np.ascontiguousarray(table).view("<u8").astype(np.uint64)
        elif name == "vec":
            out[name] = matrix(column)
        else:
            out[name] = column.to_numpy(zero_copy_only=False)
    return out


def binary(rows: np.ndarray) -> pa.Array:
    """The bytes of each row of a matrix."""
    data = np.ascontiguousarray(rows).view(np.uint8)
    ends = np.arange(len(data) + 1, dtype=np.int32) * data.shape[1]
    return pa.Array.from_buffers(pa.binary(), len(data), [None, pa.py_buffer(ends), pa.py_buffer(data)])


def encoded(df: DataFrame, model: kernels.Model, vectors: bool = True) -> DataFrame:
    """Encode every point; narrow, without a shuffle. Codes of one point depend on nothing but the model."""
    shared = df.sparkSession.sparkContext.broadcast(model)
    kind = schema(model.params, df.schema["vec"].dataType if vectors else None)  # kept as they came, so that exact distances are exact

    def kernel(batches):
        model = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                part = batch.slice(at, 4096)
                x = matrix(part.column(1))
                found = kernels.encode(model, x)
                columns = [part.column(0), pa.array(found["cell"]), pa.array(found["rho0"])]
                for level in range(1, model.params.levels + 1):
                    columns += [binary(found[f"q{level}"]), pa.array(found[f"gain{level}"]), pa.array(found[f"rho{level}"]), binary(found[f"h{level}"].astype("<u8"))]
                if vectors:
                    columns.append(part.column(1))
                yield pa.RecordBatch.from_arrays(columns, [f.name for f in kind.fields])

    return df.select("id", "vec").mapInArrow(kernel, kind)


@dataclass
class LadderIndex:
    """Model, rows, and one small row for each list. ``rows`` may be a table that was read or a plan not run yet."""

    model: kernels.Model
    rows: DataFrame
    cells: DataFrame | None = None
    stats: dict = field(default_factory=dict)

    @property
    def params(self) -> IndexParams:
        return self.model.params

    @classmethod
    def build(cls, df: DataFrame, params: IndexParams = IndexParams.small(), model: kernels.Model | None = None) -> LadderIndex:
        """Train on a bounded sample (unless a model is given) and plan the encoding of all points."""
        if model is None:
            points = df.select("id").count()
            sample = hash_ordered(df, params.sample, points)
            if not len(sample):
                raise ValueError("no points to train on")
            model = kernels.train(sample, params)
            rows = encoded(df, model)
            return cls(model, rows, cell_stats(rows), {"train_s": model.train_s, "points": points})
        rows = encoded(df, model)
        return cls(model, rows, cell_stats(rows), {"train_s": model.train_s})

    def materialized(self, path: str, partitions: int | None = None) -> LadderIndex:
        """Write, clustered by list, and read back: what a search should work on."""
        return self.write(path, partitions).read(self.rows.sparkSession, path)

    def partitions_for(self, points: int) -> int:
        """Files of some 128 MB, by the bytes of a row; eight at least."""
        p, width = self.params, 8 if "double" in self.rows.schema["vec"].dataType.simpleString() else 4
        row = 16 + p.levels * (8 + self.model.books[0].shape[0] + 8 * self.model.words64) + width * self.model.d
        return max(8, -(-points * row // FILE_BYTES))

    def write(self, path: str, partitions: int | None = None) -> LadderIndex:
        if partitions is None:
            points = self.stats.get("points")
            partitions = self.partitions_for(self.rows.select("id").count() if points is None else points)
        began = time.time()
        rows = settled(self.rows, "encoded")  # finding the ranges would encode all points once more
        rows.repartitionByRange(partitions, "cell", "id").sortWithinPartitions("cell", "rho1", "id").write.mode("overwrite").parquet(f"{path}/rows")
        self.stats["encode_s"] = time.time() - began
        spark = self.rows.sparkSession
        cell_stats(spark.read.parquet(f"{path}/rows")).coalesce(1).write.mode("overwrite").parquet(f"{path}/cells")
        meta = [(self.model.d, json.dumps(asdict(self.params)), self.stats.get("train_s", 0.0), self.stats["encode_s"], bytearray(frozen(self.model)))]
        spark.createDataFrame(meta, "d int, params string, train_s double, encode_s double, model binary").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")
        return self

    @classmethod
    def read(cls, spark: SparkSession, path: str) -> LadderIndex:
        meta = spark.read.parquet(f"{path}/meta").first()
        model = thawed(bytes(meta["model"]), IndexParams(**json.loads(meta["params"])))
        stats = {"train_s": meta["train_s"], "encode_s": meta["encode_s"], "path": path}
        return cls(model, spark.read.parquet(f"{path}/rows"), spark.read.parquet(f"{path}/cells"), stats)

    def cell_table(self) -> list:
        """The lists, a few hundred bytes each; the number of lists is a parameter. Read once: an index does not change."""
        if "lists" not in self.stats:
            self.stats["lists"] = self.cells.collect()
        return self.stats["lists"]

    def size(self) -> dict:
        """Bytes of raw vectors, codes and the rest, by formula."""
        n = self.rows.count()
        return {"points": n, **storage_bytes(n, self.model.d, self.params.levels, self.params.sub, self.params.bits)}

    def bytes_on_disk(self) -> dict:
        """Compressed bytes of each column of a written index, from the files' own footers, and of the whole folder."""
        path = self.stats["path"]
        found = column_bytes_of(self.rows.sparkSession, f"{path}/rows")
        return {**found, "total": folder_bytes(self.rows.sparkSession, path)}

    def work(self) -> dict:
        return encode_work(self.rows.count(), self.model.d, self.params.levels, self.params.sub, self.params.words, self.params.bits)

    def truncated(self, levels: int) -> LadderIndex:
        """The same index as if it had fewer rungs: codes of a rung do not depend on later ones."""
        m = self.model
        return replace(self, model=replace(m, params=replace(m.params, levels=levels), books=m.books[:levels], planes=m.planes[:levels]))

    def with_params(self, **changes) -> LadderIndex:
        return replace(self, model=replace(self.model, params=replace(self.params, **changes)))


def frozen(model: kernels.Model) -> bytes:
    """The arrays of a model as one compressed archive, without anything that could run."""
    out = io.BytesIO()
    np.savez_compressed(out, centroids=model.centroids, planes=model.planes, train_s=np.float64(model.train_s), **{f"book{i}": b for i, b in enumerate(model.books)})
    return out.getvalue()


def thawed(data: bytes, params: IndexParams) -> kernels.Model:
    held = np.load(io.BytesIO(data), allow_pickle=False)
    return kernels.Model(params, held["centroids"], [held[f"book{i}"] for i in range(params.levels)], held["planes"], float(held["train_s"]))


def _files(spark: SparkSession, path: str) -> list[tuple[str, int]]:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    found, out = place.getFileSystem(spark._jsc.hadoopConfiguration()).listFiles(place, True), []
    while found.hasNext():
        file = found.next()
        out.append((file.getPath().toString(), file.getLen()))
    return out


def folder_bytes(spark: SparkSession, path: str) -> int:
    return sum(size for _, size in _files(spark, path))


def column_bytes_of(spark: SparkSession, path: str) -> dict[str, int]:
    """Compressed bytes of each top-level column in the Parquet files below a folder; footers are read where the files lie."""
    names = [f for f, _ in _files(spark, path) if f.endswith(".parquet")]

    out: dict[str, int] = {}
    for name in names:
        reader = spark._jvm.org.apache.parquet.hadoop.ParquetFileReader.open(spark._jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(spark._jvm.org.apache.hadoop.fs.Path(name), spark._jsc.hadoopConfiguration()))
        try:
            for block in reader.getFooter().getBlocks():
                for column in block.getColumns():
                    top = column.getPath().toArray()[0]
                    out[top] = out.get(top, 0) + column.getTotalSize()
        finally:
            reader.close()
    return out


def cell_stats(rows: DataFrame) -> DataFrame:
    levels = sorted(int(c[3:]) for c in rows.columns if c.startswith("rho") and c != "rho0")
    return rows.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.max("rho0").cast("double").alias("radius"), *[F.avg(f"rho{i}").alias(f"mean_rho{i}") for i in levels])


def rung_errors(rows: DataFrame) -> DataFrame:
    """Mean, median and 95th percentile of the residual's length on each rung."""
    levels = sorted(int(c[3:]) for c in rows.columns if c.startswith("rho"))
    each = rows.select(F.explode(F.array(*[F.struct(F.lit(i).alias("rung"), F.col(f"rho{i}").cast("double").alias("rho")) for i in levels])).alias("e")).select("e.*")
    return each.groupBy("rung").agg(F.avg("rho").alias("mean"), F.percentile_approx("rho", 0.5).alias("p50"), F.percentile_approx("rho", 0.95).alias("p95"))


def validate(index: LadderIndex) -> DataFrame:
    """Counts of broken rows: residuals that grew, codes of a wrong length, repeated ids."""
    p = index.params
    grew = F.lit(False)
    for level in range(1, p.levels + 1):
        grew = grew | (F.col(f"rho{level}") > F.col(f"rho{level - 1}") * (1 + 1e-5))
    sub = len(index.model.books[0])
    wrong = F.lit(False)
    for level in range(1, p.levels + 1):
        wrong = wrong | (F.octet_length(f"q{level}") != sub) | (F.octet_length(f"h{level}") != 8 * index.model.words64)
    one = index.rows.agg(F.count_if(grew).alias("grew"), F.count_if(wrong).alias("wrong_length"), F.count(F.lit(1)).alias("points"))
    twice = index.rows.groupBy("id").count().where("count > 1").agg(F.count(F.lit(1)).alias("repeated_ids"))
    return one.crossJoin(twice)
