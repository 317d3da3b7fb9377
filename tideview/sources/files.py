"""Small files on any Hadoop file system, and a write that only one of several writers can win."""

from __future__ import annotations

import os
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import SparkSession


def hadoop_path(spark: SparkSession, path: str):  # noqa: ANN201
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def publish_once(spark: SparkSession, path: str, text: str) -> bool:
    """Write a small file that nobody has written yet; False if somebody has. The text is complete before its name is there:
    it is written under a name of its own and then linked (local files) or renamed without overwriting, which fails on an existing name."""
    p, fs = hadoop_path(spark, path)
    temporary = f"{path}.{uuid.uuid4().hex}.tmp"
    tmp, _ = hadoop_path(spark, temporary)
    out = fs.create(tmp, True)
    out.write(bytearray(text.encode("utf-8")))
    out.close()
    jvm = spark.sparkContext._jvm
    if fs.getScheme() == "file":
        local = lambda x: x.toUri().getPath()
        try:
            os.link(local(fs.makeQualified(tmp)), local(fs.makeQualified(p)))
            return True
        except FileExistsError:
            return False
        finally:
            fs.delete(tmp, False)
    try:
        context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(p.toUri(), spark.sparkContext._jsc.hadoopConfiguration())
        none = spark.sparkContext._gateway.new_array(jvm.org.apache.hadoop.fs.Options.Rename, 1)
        none[0] = jvm.org.apache.hadoop.fs.Options.Rename.NONE
        context.rename(fs.makeQualified(tmp), fs.makeQualified(p), none)
        return True
    except Py4JJavaError as e:
        fs.delete(tmp, False)
        if "FileAlreadyExists" in str(e.java_exception):
            return False
        raise


def read_text(spark: SparkSession, path: str) -> str | None:
    p, fs = hadoop_path(spark, path)
    if not fs.exists(p):
        return None
    stream = fs.open(p)
    try:
        return bytes(stream.readAllBytes()).decode("utf-8")
    finally:
        stream.close()


def list_names(spark: SparkSession, path: str) -> list[str]:
    p, fs = hadoop_path(spark, path)
    return sorted(x.getPath().getName() for x in fs.listStatus(p)) if fs.exists(p) else []


def delete_path(spark: SparkSession, path: str) -> None:
    p, fs = hadoop_path(spark, path)
    fs.delete(p, True)


def bytes_under(spark: SparkSession, path: str) -> int:
    p, fs = hadoop_path(spark, path)
    return int(fs.getContentSummary(p).getLength()) if fs.exists(p) else 0
