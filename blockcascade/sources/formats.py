"""Baseline file formats: sizes and read times of Parquet and ORC with each codec at hand."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Brotli and LZO classes are missing here; BZip2 is no codec of either writer.
VARIANTS = {
    "parquet_none": ("parquet", "uncompressed"), "parquet_snappy": ("parquet", "snappy"), "parquet_lz4": ("parquet", "lz4"), "parquet_zstd": ("parquet", "zstd"), "parquet_gzip": ("parquet", "gzip"),
    "orc_none": ("orc", "none"), "orc_snappy": ("orc", "snappy"), "orc_lz4": ("orc", "lz4"), "orc_zstd": ("orc", "zstd"), "orc_zlib": ("orc", "zlib"),
}
UNAVAILABLE = ("parquet_brotli", "parquet_lzo", "parquet_bzip2", "closed column stores A to D")
ROW_GROUP_BYTES = 16 << 20


def write(df: DataFrame, fmt: str, codec: str, path: str, **options: str) -> None:
    """One of the baseline formats; ORC keeps dictionaries up to 80 % distinct values."""
    own = {"parquet.block.size": str(ROW_GROUP_BYTES)} if fmt == "parquet" else {"orc.dictionary.key.threshold": "0.8"}
    df.write.format(fmt).option("compression", codec).options(**own, **options).save(path)


def size(spark: SparkSession, path: str) -> int:
    """Bytes of the data files under a path, from the listing alone."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").load(path)
    return files.agg(F.coalesce(F.sum("length"), F.lit(0))).first()[0]


def read(spark: SparkSession, fmt: str, path: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.format(fmt).load(path)
    return df.select(*columns) if columns else df


def column_bytes(spark: SparkSession, path: str) -> dict[str, int]:
    """Compressed bytes of each column's chunks in a Parquet folder, from the footers alone."""
    jvm, conf, out = spark._jvm, spark._jsc.hadoopConfiguration(), {}
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").load(path).select("path").collect()
    for r in files:
        for group in jvm.org.apache.parquet.hadoop.ParquetFileReader.readFooter(conf, jvm.org.apache.hadoop.fs.Path(r.path)).getBlocks():
            for chunk in group.getColumns():
                name = chunk.getPath().toDotString().partition(".")[0]
                out[name] = out.get(name, 0) + chunk.getTotalSize()
    return out
