"""Tables and files in the folder that driver and executors share."""

from __future__ import annotations

import contextlib
import os
import uuid

from pyspark.sql import DataFrame, SparkSession

from heavybox.storage import delete_folder, drop_table, new_folder, save_table, shared_dir, ship_package

__all__ = ["delete_folder", "drop_table", "new_file", "new_folder", "open_random", "open_stream", "save_table", "shared_dir", "ship_package", "table"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# Files: written by executors under a name of the attempt's own, moved into place when whole.


def _filesystem(path: str):
    from pyarrow import fs

    if "://" in path or path.startswith("file:"):
        if path.startswith("file:") and not path.startswith("file://"):
            path = "file://" + path[5:]
        return fs.FileSystem.from_uri(path)
    return fs.LocalFileSystem(), path


@contextlib.contextmanager
def new_file(path: str):
    """An output stream to path; the file appears under that name only when the block ends well."""
    system, at = _filesystem(path)
    system.create_dir(os.path.dirname(at), recursive=True)
    draft = f"{at}.{uuid.uuid4().hex}.part"
    try:
        with system.open_output_stream(draft, compression=None) as out:
            yield out
        system.move(draft, at)
    except BaseException:
        with contextlib.suppress(Exception):
            system.delete_file(draft)
        raise


def open_stream(path: str):
    system, at = _filesystem(path)
    return system.open_input_stream(at, compression=None)


def open_random(path: str):
    system, at = _filesystem(path)
    return system.open_input_file(at)
