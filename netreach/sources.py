"""Tables with declared schemas, edge lists, request and filter files, result sinks, and a data source for road networks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table under its declared schema; columns and filters are pushed into the scan."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, fmt: str = "text") -> DataFrame:
    """Edges (a, b, w, _corrupt) from text with three numbers a line, or CSV. Lines that begin with # and blank lines are
    skipped; what does not parse has null numbers and the line in _corrupt."""
    lines = spark.read.text(path).filter(~F.col("value").rlike(r"^\s*(#|$)"))
    sep = r"\s+" if fmt == "text" else r"\s*,\s*"
    parts = F.split(F.trim("value"), sep)
    number = lambda i: F.expr(f"try_cast(parts[{i}] as bigint)")
    parsed = lines.select("value", parts.alias("parts")).filter((F.lit(fmt) == "text") | (F.lower(F.get("parts", F.lit(0))) != "a"))
    parsed = parsed.select("value", F.size("parts").alias("n"), *[F.when(F.size("parts") == 3, number(i)).alias(c) for i, c in enumerate("abw")])
    bad = F.col("a").isNull() | F.col("b").isNull() | F.col("w").isNull()
    return parsed.select(*[F.when(~bad, F.col(c)).alias(c) for c in "abw"], F.when(bad, F.col("value")).alias("_corrupt"))


def requests(spark: SparkSession, path: str) -> DataFrame:
    """(path, keywords array<string>, r bigint) from text files: a line of keywords, separated by commas or blanks, and a line
    with r. One file is one request."""
    text = spark.read.text(path, wholetext=True).select(F.input_file_name().alias("path"), F.split(F.trim("value"), r"\r?\n").alias("lines"))
    words = F.filter(F.split(F.get("lines", F.lit(0)), r"[,\s]+"), lambda w: w != "")
    return text.select("path", words.alias("keywords"), F.expr("try_cast(trim(lines[1]) as bigint)").alias("r"))


def json_requests(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("query_id bigint, keywords array<string>, r bigint").json(path)


def node_filter(spark: SparkSession, path: str) -> DataFrame:
    """(node) from a text file with one id a line, or from Parquet."""
    if path.endswith(".parquet"):
        return spark.read.parquet(path).select(F.col("node").cast("bigint"))
    return spark.read.text(path).select(F.expr("try_cast(trim(value) as bigint)").alias("node")).filter("node is not null")


def write(df: DataFrame, path: str, fmt: str = "parquet") -> str:
    """A result directory in parquet, csv, json or orc. CSV takes no arrays or maps."""
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)
    return path


SLICE_BYTES = 64 << 20  #: what a task of the roadnet source holds in memory at most, about


class _Slice(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _EdgeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.parts, self.bytes = options["path"], int(options.get("partitions", 4)), int(options.get("sliceBytes", SLICE_BYTES))

    def partitions(self):
        import pyarrow.fs as pafs

        store, path = pafs.FileSystem.from_uri(self.path) if "://" in self.path else (pafs.LocalFileSystem(), self.path)
        size = store.get_file_info(path).size
        step = min(self.bytes, -(-max(size, 1) // self.parts))
        return [_Slice(a, min(size, a + step)) for a in range(0, max(size, 1), step)]

    def read(self, part: _Slice):
        import pyarrow.fs as pafs

        store, path = pafs.FileSystem.from_uri(self.path) if "://" in self.path else (pafs.LocalFileSystem(), self.path)
        with store.open_input_file(path) as f:
            at = max(0, part.start - 1)
            f.seek(at)
            data = f.read(part.end - at)
            while data and not data.endswith(b"\n") and (more := f.read(4096)):  # the line that the slice ends in is its own
                cut = more.find(b"\n")
                data += more if cut < 0 else more[: cut + 1]
        if part.start:
            data = data.partition(b"\n")[2] if data[:1] != b"\n" else data[1:]
        for line in data.decode(errors="replace").splitlines():
            words = line.split()
            if words and not words[0].startswith("#"):
                fine = len(words) == 3 and all(w.lstrip("+-").isdigit() and abs(int(w)) < 1 << 63 for w in words)
                yield (*map(int, words), None) if fine else (None, None, None, line)


class RoadNetworkSource(DataSource):
    """spark.read.format("roadnet").load(path): an edge file of three numbers a line, read in slices of bytes. As edge_list does,
    it skips comments and blank lines and gives a line that does not parse as it stands in _corrupt."""

    @classmethod
    def name(cls) -> str:
        return "roadnet"

    def schema(self) -> str:
        return "a bigint, b bigint, w bigint, _corrupt string"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _EdgeReader(self.options)
