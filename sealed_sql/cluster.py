"""Makes this package importable on executors, whatever their working folder."""

from __future__ import annotations

import tempfile
import zipfile
from collections.abc import Callable, Iterable
from concurrent.futures import ThreadPoolExecutor
from pathlib import Path

from pyspark import inheritable_thread_target
from pyspark.sql import SparkSession

#: Spark jobs that the driver has run at once, where they do not depend on each other.
AT_ONCE = 4

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send the package's sources to the executors, once per application (Spark's file server distributes them)."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    to = Path(tempfile.mkdtemp(prefix="sealed-sql-")) / "sealed_sql_package.zip"
    with zipfile.ZipFile(to, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    sc.addPyFile(str(to))
    _shipped.add(sc.applicationId)


def at_once(f: Callable, xs: Iterable) -> list:
    """f of each, in order; small jobs leave cores idle, so several run at a time."""
    xs = list(xs)
    if len(xs) < 2:
        return [f(x) for x in xs]
    inherits = inheritable_thread_target(SparkSession.active())
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return [r.result() for r in [pool.submit(inherits(f) if callable(inherits) else f, x) for x in xs]]
