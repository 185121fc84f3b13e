"""What the text operators share: reading, cutting lineage, and shipping Python code to executors.

Lineage is cut by a Parquet table in the folder named by ``spark.checkpoint.dir``, which
all executors of a cluster share; a lost executor then only costs a re-read.
"""

from __future__ import annotations

import sys
import tempfile
import uuid

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words of every operator: runs of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def by_value(module: str) -> None:
    """Pickle a module's functions by value, so executors need not be able to import it."""
    cloudpickle.register_pickle_by_value(sys.modules[module])


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The shared folder for intermediate tables; a temporary one only where none is set (tests)."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        sc.setCheckpointDir(found := tempfile.mkdtemp(prefix="checkpoints"))
    return found.rstrip("/")


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: each step then runs once."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    jvm_path = spark._jvm.org.apache.hadoop.fs.Path(path)
    jvm_path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(jvm_path)
    return spark.read.schema(df.schema).parquet(path)


def n_words(text: str | Column) -> Column:
    """Number of words of a text column; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


by_value(__name__)
