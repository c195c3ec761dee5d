"""Tables that a session builds once and reads many times: histories and indexes in their stored layout."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import SparkSession

from .shared import shared_dir

_paths: dict[tuple[str, str, str], str] = {}


def kept(spark: SparkSession, source: str, name: str, write: Callable[[str], None]) -> str:
    """The path of the table ``name`` made from ``source``, written by ``write(path)`` when it is asked for first."""
    key = (spark.sparkContext.applicationId, source, name)
    if key not in _paths:
        path = f"{shared_dir(spark)}/store/{name}-{uuid.uuid4().hex}"
        write(path)
        _paths[key] = path
    return _paths[key]
