"""partfuse: merges many clusterings of the same objects into one, on Spark."""

from __future__ import annotations

_shipped: set[str] = set()


def ship(spark) -> None:
    """Sends this package to the executors once per Spark application, for clusters where it isn't installed."""
    import os
    import shutil
    import tempfile

    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    here = os.path.dirname(os.path.abspath(__file__))
    folder = tempfile.mkdtemp(prefix="partfuse-code-")
    shutil.copytree(here, os.path.join(folder, "src", "partfuse"), ignore=shutil.ignore_patterns("__pycache__"))
    spark.sparkContext.addPyFile(shutil.make_archive(os.path.join(folder, "partfuse_code"), "zip", os.path.join(folder, "src")))
    _shipped.add(app)
