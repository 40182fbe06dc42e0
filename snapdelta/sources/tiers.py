"""Deltas through tiers: captured at once, then written behind the caller's back to ever slower folders."""

from __future__ import annotations

import queue
import threading
import time

from pyspark.sql import DataFrame

from snapdelta.scratch import materialise, release


class TieredSink:
    """Writes tables below the folders of ``tiers``, the fastest first, the durable one last.

    ``put`` writes the table to the shared scratch folder before it returns, so that its source may change at once and no executor holds the
    only copy; a worker then writes it from there to every folder in turn and deletes the captured copy, also where a write failed.  At most
    ``capacity`` tables are captured at a time: a caller that is faster than the tiers waits in ``put``.  Without ``asynchronous`` the
    caller waits for the durable write itself.  ``stall_ms`` tells how long each ``put`` took, ``durable_ms`` how long until its table
    was in the last tier.  A failed write is raised by the next ``put`` or by ``close``; ``put`` replaces what an earlier try with the
    same name left behind.
    """

    def __init__(self, path: str, capacity: int = 2, asynchronous: bool = True, tiers: tuple[str, ...] = ()) -> None:
        self.tiers = (*(t.rstrip("/") for t in tiers), path.rstrip("/"))
        self.asynchronous = asynchronous
        self.stall_ms: dict[str, float] = {}
        self.durable_ms: dict[str, float] = {}
        self._failed: BaseException | None = None
        self._room = threading.Semaphore(capacity)
        self._todo: queue.Queue = queue.Queue()
        self._worker = threading.Thread(target=self._drain, daemon=True)
        if asynchronous:
            self._worker.start()

    def _write(self, name: str, df: DataFrame, began: float) -> None:
        for tier in self.tiers:
            df.write.mode("overwrite").parquet(f"{tier}/{name}")
        self.durable_ms[name] = 1000 * (time.perf_counter() - began)

    def _drain(self) -> None:
        while (item := self._todo.get()) is not None:
            name, df, began = item
            try:
                self._write(name, df, began)
            except Exception as error:  # handed to the caller
                self._failed = error
            finally:
                release(df)
                self._room.release()

    def _check(self) -> None:
        if self._failed is not None:
            failed, self._failed = self._failed, None
            raise failed

    def put(self, name: str, df: DataFrame) -> None:
        self._check()
        began = time.perf_counter()
        if self.asynchronous:
            self._room.acquire()
            try:
                held = materialise(df, "tier")
            except Exception:
                self._room.release()
                raise
            self._todo.put((name, held, began))
        else:
            self._write(name, df, began)
        self.stall_ms[name] = 1000 * (time.perf_counter() - began)

    def close(self) -> None:
        """Wait until everything is durable."""
        if self.asynchronous and self._worker.is_alive():
            self._todo.put(None)
            self._worker.join()
        self._check()
