"""Where log records live: files put only if absent, read by number, and committed by a rename that never overwrites."""

from __future__ import annotations

import json
import time
import uuid
from collections.abc import Callable
from typing import Protocol, TypeVar

from pyspark.sql import SparkSession

from lakeindex.errors import ConcurrentOpAborted
from lakeindex.oplog import states
from lakeindex.oplog.entry import LogEntry

T = TypeVar("T")


class LogStore(Protocol):
    """What a log needs of a file system. Object stores need a conditional put behind ``put_if_absent``."""

    def put_if_absent(self, path: str, text: str) -> bool: ...
    def read(self, path: str) -> str: ...
    def names(self, path: str) -> list[str]: ...
    def delete(self, path: str) -> None: ...


class HadoopStore:
    """Any file system that Spark's session can reach."""

    def __init__(self, spark: SparkSession) -> None:
        self.jvm, self.conf = spark._jvm, spark._jsc.hadoopConfiguration()

    def _at(self, path: str) -> tuple:
        p = self.jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.conf), p

    def put_if_absent(self, path: str, text: str) -> bool:
        """Written under another name first, so that readers never see half a record; the rename fails where one is."""
        fs, target = self._at(path)
        temp = self.jvm.org.apache.hadoop.fs.Path(target.getParent(), f"_{uuid.uuid4().hex}")
        fs.mkdirs(target.getParent())
        out = fs.create(temp, False)
        out.write(bytearray(text.encode()))
        out.close()
        context = self.jvm.org.apache.hadoop.fs.FileContext.getFileContext(target.toUri() if target.toUri().getScheme() else self.jvm.org.apache.hadoop.fs.FileSystem.getDefaultUri(self.conf), self.conf)
        options = self.jvm.java.lang.reflect.Array.newInstance(self.jvm.java.lang.Class.forName("org.apache.hadoop.fs.Options$Rename"), 0)
        try:
            context.rename(temp, target, options)
            return True
        except Exception as e:
            fs.delete(temp, False)
            if "FileAlreadyExists" in str(e):
                return False
            raise

    def read(self, path: str) -> str:
        fs, p = self._at(path)
        stream = fs.open(p)
        try:
            return bytes(self.jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
        finally:
            stream.close()

    def names(self, path: str) -> list[str]:
        fs, p = self._at(path)
        return sorted(s.getPath().getName() for s in fs.listStatus(p)) if fs.exists(p) else []

    def delete(self, path: str) -> None:
        fs, p = self._at(path)
        fs.delete(p, True)


class OpLog:
    """The numbered records of one index."""

    def __init__(self, store: LogStore, folder: str) -> None:
        self.store, self.folder = store, folder

    def _path(self, n: int) -> str:
        return f"{self.folder}/_oplog/{n:010d}"

    def ids(self) -> list[int]:
        return [int(x) for x in self.store.names(f"{self.folder}/_oplog") if x.isdigit()]

    def at(self, n: int) -> LogEntry:
        return LogEntry.from_json(self.store.read(self._path(n)))

    def latest(self) -> LogEntry | None:
        ids = self.ids()
        return self.at(ids[-1]) if ids else None

    def latest_stable(self) -> LogEntry | None:
        """The snapshot that readers use: the last record in a stable state."""
        for n in reversed(self.ids()):
            if (e := self.at(n)).stable:
                return e
        return None

    def entries(self) -> list[LogEntry]:
        return [self.at(n) for n in self.ids()]

    def put(self, entry: LogEntry) -> LogEntry:
        """Adds a record under its number; whoever comes second is aborted."""
        entry = entry.but(at=time.time())
        if not self.store.put_if_absent(self._path(entry.id), entry.to_json()):
            raise ConcurrentOpAborted(f"record {entry.id} of {self.folder} is taken")
        return entry

    def begin(self, op: str, draft: LogEntry) -> LogEntry:
        """The record of a running operation, right after the one that its draft was made from.

        Raises where that record's state does not admit the operation. Whoever has written meanwhile holds the next number,
        so what an operation does is never put on top of records that it has not read.
        """
        running = states.begin(op, draft.state if draft.id else states.GONE)
        return self.put(draft.but(id=draft.id + 1, op=op, state=running))

    def commit(self, running: LogEntry, done: LogEntry) -> LogEntry:
        """The record with the final state, right after the running one's."""
        return self.put(done.but(id=running.id + 1, op=running.op, state=states.end(running.op), history=(*done.history, (running.op, running.id + 1))))

    def intents(self) -> list[dict]:
        return [json.loads(self.store.read(f"{self.folder}/_oplog/{x}")) for x in self.store.names(f"{self.folder}/_oplog") if x.startswith("intent-")]

    def intend(self, op: str, owner: str) -> str:
        """Notes who is about to do what, before anything is done."""
        name = f"intent-{time.time_ns():020d}-{uuid.uuid4().hex[:8]}"
        self.store.put_if_absent(f"{self.folder}/_oplog/{name}", json.dumps({"op": op, "owner": owner, "at": time.time()}))
        return name


def with_retry(do: Callable[[], T], times: int = 3) -> T:
    """Runs ``do`` again when another writer came first."""
    for left in range(times - 1, -1, -1):
        try:
            return do()
        except ConcurrentOpAborted:
            if not left:
                raise
    raise AssertionError("unreachable")
