"""A session in files: base, dependencies and indexes, each batch of inserts with one change of the manifest.

A batch writes its inserts, the new dependencies and the index files into folders named by its number, and last a manifest
of one row that names them all. A failure before that leaves the old manifest in force, and the batch, when it comes
again, overwrites what it wrote. The base is read from the folders that the manifest names: its plan does not grow by a
union a batch.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexdep.model import OrderDep
from lexdep.operators import index as ix
from lexdep.operators.maintain import Change, Session, applied, appended

MANIFEST = "version long, batch_id long, told string"


class SessionStore:
    """A folder that holds a session's versions."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder

    def create(self, sess: Session) -> Session:
        """Writes the session as version 0; its indexes stay where they are."""
        sess.base.select(*sess.attrs).write.mode("overwrite").parquet(f"{self.folder}/base/part=0")
        return self._commit(sess.attrs, sess.nulls, sess.sigma, sess.indexes, 0, -1, [f"{self.folder}/base/part=0"])

    def _commit(self, attrs, nulls, sigma, indexes, version: int, batch_id: int, parts: list[str]) -> Session:
        told = {"attrs": attrs, "nulls": nulls, "sigma": [[od.lhs, od.rhs] for od in sorted(sigma)], "indexes": [ix.describe(i) for i in indexes], "parts": parts}
        row = self.spark.createDataFrame([(version, batch_id, json.dumps(told))], MANIFEST).coalesce(1)
        row.write.mode("overwrite").parquet(f"{self.folder}/manifest/{version:012d}")
        return self._session(version, batch_id, told, indexes)

    def _session(self, version: int, batch_id: int, told: dict, indexes: list[ix.ListIndex]) -> Session:
        base = self.spark.read.parquet(*told["parts"]).select(*told["attrs"])
        return Session(base, tuple(told["attrs"]), {OrderDep(tuple(x), tuple(y)) for x, y in told["sigma"]}, indexes, told["nulls"], version, {batch_id: version})

    def _latest(self):
        return self.spark.read.schema(MANIFEST).option("recursiveFileLookup", True).parquet(f"{self.folder}/manifest").orderBy(F.desc("version")).first()

    def load(self) -> Session:
        """The latest version, its indexes' directories read anew; seen_batches names its last batch."""
        row = self._latest()
        told = json.loads(row["told"])
        return self._session(row["version"], row["batch_id"], told, [ix.described(self.spark, i) for i in told["indexes"]])

    def apply(self, sess: Session, changes: list[Change], delta: DataFrame, batch_id: int) -> Session:
        """The next version. A batch that the session has, or one before it, changes nothing."""
        if sess.seen_batches and batch_id <= max(sess.seen_batches):
            return sess
        parts = json.loads(self._latest()["told"])["parts"]
        part = f"{self.folder}/base/part={sess.version + 1}"
        delta.select(*sess.attrs).write.mode("overwrite").parquet(part)
        return self._commit(sess.attrs, sess.nulls, applied(sess.sigma, changes), appended(sess, delta), sess.version + 1, batch_id, [*parts, part])
