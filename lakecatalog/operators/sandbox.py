"""FT-2: risky readers run in a child process; one that hangs or crashes gives an error row and nothing else."""

from __future__ import annotations

import multiprocessing as mp
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame


def _work(reader: Callable[[str], str], pipe) -> None:
    while True:
        value = pipe.recv()
        try:
            pipe.send(("ok", reader(value)))
        except Exception as e:
            pipe.send(("error", f"{type(e).__name__}: {e}"))


class Child:
    """One child process that is replaced when it stalls or dies."""

    def __init__(self, reader: Callable[[str], str], timeout: float):
        self.reader, self.timeout, self.process = reader, timeout, None

    def read(self, value: str) -> tuple[str | None, str | None]:
        if self.process is None or not self.process.is_alive():
            context = mp.get_context("fork")
            self.pipe, other = context.Pipe()
            self.process = context.Process(target=_work, args=(self.reader, other), daemon=True)
            self.process.start()
            other.close()
        try:
            self.pipe.send(value)
            if not self.pipe.poll(self.timeout):
                self.close()
                return None, "stalled"
            kind, out = self.pipe.recv()
            return (out, None) if kind == "ok" else (None, out)
        except (EOFError, OSError):
            self.close()
            return None, "crashed"

    def close(self) -> None:
        if self.process is not None:
            self.process.kill()
            self.process.join()
            self.process = None


def sandbox(df: DataFrame, key: str, column: str, reader: Callable[[str], str], timeout: float = 5.0) -> DataFrame:
    """key, value, error of every row; a task keeps one child at a time."""
    kind = df.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        child = Child(reader, timeout)
        try:
            for batch in batches:
                found = [child.read(v) for v in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.string())], names=[key, "value", "error"])
        finally:
            child.close()

    return df.select(key, column).mapInArrow(run, f"{key} {kind}, value string, error string")
