"""Helpers shared by the corpus operators: the library's settled tables, and what
Python workers and ids need."""

from __future__ import annotations

import sys

from pyspark.sql import functions as F

from privnn.util import new_path, settle, shared_dir, table

__all__ = ["crc_of_id", "new_path", "settle", "shared_dir", "table", "worker_cache"]


def worker_cache() -> dict:
    """A dict that lives as long as the Python worker process."""
    return sys.__dict__.setdefault("_privnn_worker_cache", {})


def crc_of_id(column: str):
    """crc32 of the id's decimal text."""
    return F.crc32(F.col(column).cast("string").cast("binary"))
