"""Session helpers that work with whatever session there is."""

from __future__ import annotations

import re
import tempfile
from uuid import uuid4

from pyspark.sql import SparkSession


def scratch(spark: SparkSession, what: str) -> str:
    """A fresh path below the folder that all executors share. Only a session on one machine may name none."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not base and not re.match(r"local(\[[^]]*\])?$", sc.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{(base or tempfile.mkdtemp(prefix='structpack_')).rstrip('/')}/{what}-{uuid4().hex}"
