"""What the operators share: reading tables, and cutting lineage into the shared folder."""

from __future__ import annotations

import tempfile
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as bytes.split() and the word patterns below see it
SPACE = r"[\x20\x09-\x0D]+"
#: what separates alphanumeric words, for a text whose A-Z aren't lower-cased yet
NOT_ALNUM = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"

#: bytes.translate() table: A-Z to a-z, other ASCII that isn't a letter or digit to a space
ALNUM_TABLE = bytes(
    b + 32 if 65 <= b <= 90 else b if b >= 128 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256)
)


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def alnum_words(text: str | None) -> list[bytes]:
    """Lower-cased alphanumeric words; letters beyond ASCII count as they are."""
    return text.encode("utf-8", "surrogatepass").translate(ALNUM_TABLE).split() if text else []


def words_of(text) -> F.Column:
    """Words between ASCII white space; none for null."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE), "")


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir. Only where it is unset, as in tests, a local one is made and remembered."""
    given = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("veil.scratch", None)
    if not given:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        given = tempfile.mkdtemp(prefix="veil-")
        spark.conf.set("veil.scratch", given)
    return given.rstrip("/")


class Scratch:
    """Tables written to the shared folder. A table cuts lineage and survives the loss of executors."""

    def __init__(self, spark: SparkSession, tag: str):
        self.spark, self.root = spark, f"{shared_folder(spark)}/veil/{tag}-{uuid.uuid4().hex}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def clear(self) -> None:
        """All of this scratch's tables go. For what no frame in use reads any more."""
        self.drop("")

    def drop(self, *names: str) -> None:
        jvm = self.spark.sparkContext._jvm
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}".rstrip("/"))
            path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def first_of_each(rows: DataFrame, by: str, n: int) -> DataFrame:
    """n rows at most for each value of a column with few values, by a hash of doc_id: a top-n for each, none of them gathered whole."""
    values = [r[0] for r in rows.select(by).where(F.col(by).isNotNull()).distinct().collect()]
    parts = [rows.where(F.col(by) == v).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n) for v in sorted(values)]
    return reduce(DataFrame.unionByName, parts) if parts else rows.limit(0)
