"""Indexes of collections that are written once a session and read by all its queries.

An index lies in the session's shared folder under the collection's name and the files it was made of; a collection whose input
files have changed is indexed anew.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

from pyspark.sql import SparkSession

from nestspark.functions.session import shared_folder
from nestspark.operators.index import SetIndex, store
from nestspark.sources.shred import Shredded

_known: dict[tuple, SetIndex] = {}


def _inputs(shredded: Shredded) -> str:
    """Names, sizes and times of the files that a collection reads; a generated one has none."""
    files = sorted(shredded.nodes.inputFiles())
    if not files:
        return ""
    jvm = shredded.nodes.sparkSession.sparkContext._jvm
    conf = shredded.nodes.sparkSession.sparkContext._jsc.hadoopConfiguration()
    out = []
    for name in files:
        path = jvm.org.apache.hadoop.fs.Path(name)
        status = path.getFileSystem(conf).getFileStatus(path)
        out.append(f"{name} {status.getLen()} {status.getModificationTime()}")
    return "\n".join(out)


def indexed(spark: SparkSession, name: str, make: Callable[[], Shredded]) -> SetIndex:
    """The stored index of the collection that ``make`` gives; ``name`` tells collections over the same files apart."""
    shredded = make()
    key = hashlib.sha256(f"{name}\n{_inputs(shredded)}".encode()).hexdigest()[:24]
    folder = f"{shared_folder(spark)}/set-index-{key}"
    at = (spark.sparkContext.applicationId, folder)
    if at not in _known:
        held = [shredded]
        del shredded
        _known[at] = store(held.pop(), folder)  # nothing else holds the frame, so its shuffles' files can go
    index = _known[at]
    return index if index.nodes.sparkSession is spark else SetIndex.read(spark, folder)


def collection(spark: SparkSession, make: Callable[..., Shredded], d: str, **options) -> SetIndex:
    """The stored index of a collection over the tables in ``d``."""
    return indexed(spark, f"{make.__name__} {sorted(options.items())} {d}", lambda: make(spark, d, **options))
