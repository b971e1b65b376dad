"""What several answers of one query have in common: made once, stored, removed after its last reader."""

from __future__ import annotations

import threading
from collections import Counter
from collections.abc import Callable

from pyspark.sql import DataFrame

from .graph import shared_folder

#: Answers that must read a matrix, or a join, for it to be stored: a write and a read cost about what it costs to make it.
SHARED_BY = 3


class Shared:
    """Matrices, and joins up to where the answers' orders part, that SHARED_BY answers or more read. Each is made whole by
    the first answer that asks for it, from what is stored already; the others wait for it. Nothing is left out: each answer
    makes all that it alone has."""

    def __init__(self, answers: list):
        parts = [a.parts() for a in answers]
        uses = Counter(k for mats, chains in parts for k in {*mats, *(k for chain in chains for k in chain)})
        self.keys = {}
        for a, (mats, chains) in zip(answers, parts, strict=True):
            ends = [k for chain in chains for k, longer in zip(chain, [*chain[1:], None], strict=True) if uses[k] > uses[longer]]
            self.keys[a] = {k for k in (*mats, *ends) if uses[k] >= SHARED_BY}
            a.shared = self
        self.left = Counter(k for own in self.keys.values() for k in own)
        self.lock, self.locks = threading.Lock(), {k: threading.Lock() for k in self.left}
        self.stored: dict[tuple, tuple[str, DataFrame]] = {}
        # answers that have much in common follow one another, so that little is stored at a time
        last = {a: repr([chain[-1:] for chain in chains]) for a, (_, chains) in zip(answers, parts, strict=True)}
        self.answers = sorted(answers, key=last.get)

    def get(self, own, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
        """The matrix, or join, of this key for an answer that was counted as its reader; for others it is made anew."""
        if key not in self.keys.get(own, ()):
            return make()
        with self.locks[key]:
            if key not in self.stored:
                df = make()
                path = shared_folder(df.sparkSession, "common")
                df.write.parquet(path)
                self.stored[key] = path, df.sparkSession.read.schema(df.schema).parquet(path)
            return self.stored[key][1]

    def done(self, own) -> None:
        """This answer has been read. What no other will read goes."""
        with self.lock:
            keys = self.keys.pop(own, ())
            self.left.subtract(keys)
            over = [k for k in keys if not self.left[k]]
        for k in over:
            self._remove(k)

    def release(self) -> None:
        for k in list(self.stored):
            self._remove(k)

    def _remove(self, key: tuple) -> None:
        if key in self.stored:
            path, df = self.stored.pop(key)
            at = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(at, True)
