"""Files of the shared folder as executors' Python sees them.

Only folders that the operators themselves write go this way; input tables are
read by Spark.  Any store that pyarrow can open will do (file, hdfs, s3, gs).
"""

from __future__ import annotations

from pyarrow import fs


def store(uri: str) -> tuple[fs.FileSystem, str]:
    """The file system of a URI or local path, and the path within it."""
    if "://" in uri or uri.startswith("file:"):
        return fs.FileSystem.from_uri("file://" + uri[5:] if uri.startswith("file:/") and not uri.startswith("file://") else uri)
    return fs.LocalFileSystem(), uri
