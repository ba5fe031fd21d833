"""Helpers that the corpus operators share: tables, shared storage, Arrow batches, text units."""

from __future__ import annotations

import ctypes
import gc
import re
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes and rows handed to Python at a time; bound what a worker holds besides its input batch.
BYTES, ROWS = 8 << 20, 4096

#: The white space of the public splitting pattern (the Unicode White_Space set).
WHITE_SPACE = "\t\n\x0b\x0c\r \x85\xa0                　"

#: A unit is the white space before a word and the word, or white space at the end of the text.
#: Where a non-space meets a space the public pattern always starts a new match, so units can be
#: encoded one by one and their results joined.
UNIT = re.compile(f"[{WHITE_SPACE}]*[^{WHITE_SPACE}]+|[{WHITE_SPACE}]+")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Where that is unset, a local
    session (tests) gets a folder of its own, which is also set as the checkpoint folder; a cluster
    session gets an error, since a folder of one machine would lose rows."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext.getCheckpointDir()
        if held is None:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
            held = spark.sparkContext.getCheckpointDir()
        root = held
    return root.rstrip("/")


#: Tables that this thread has written and not discarded, by path in order.
_held = threading.local()
#: Spark removes the shuffle files of a query when it ends, if this is set; a stage that is retried
#: meanwhile writes them again.
_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _held.paths = [*getattr(_held, "paths", ()), path]
    return path


def written(df: DataFrame, name: str) -> DataFrame:
    """The same rows from a table written to the shared folder: cuts lineage, survives executors.
    The shuffle files of the query that writes it go as soon as it ends."""
    spark = df.sparkSession
    path = shared_path(spark, name)
    before = spark.conf.get(_CLEAN, None)
    spark.conf.set(_CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(_CLEAN) if before is None else spark.conf.set(_CLEAN, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.shared_path = path
    return out


def marker() -> int:
    """A place in this thread's list of written tables, for ``discard``."""
    return len(getattr(_held, "paths", ()))


def discard(spark: SparkSession, since: int, *keep: DataFrame) -> None:
    """Delete the tables written since the marker, but for those of ``keep`` (results of ``written``).
    Only call it when nothing that is still to run reads them."""
    kept = {k.shared_path for k in keep}
    paths = getattr(_held, "paths", [])
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    for path in paths[since:]:
        if path not in kept:
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(conf).delete(where, True)
    _held.paths = paths[:since] + [p for p in paths[since:] if p in kept]


def text_key(text: Column) -> tuple[Column, Column]:
    """Two 64-bit hashes that tell texts apart."""
    return F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(1), text, F.length(text)).alias("k2")


def unused(df: DataFrame, name: str) -> str:
    """A column name that the table does not have, whatever its case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def portions(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows of at most BYTES and ROWS, or of one row that is longer."""
    sizes = np.zeros(batch.num_rows, np.int64)
    for column in batch.columns:
        if pa.types.is_string(column.type) or pa.types.is_binary(column.type):
            sizes += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
    at = 0
    total = np.concatenate(([0], np.cumsum(sizes)))
    while at < batch.num_rows:
        to = min(max(at + 1, int(np.searchsorted(total, total[at] + BYTES, "right")) - 1), at + ROWS, batch.num_rows)
        yield batch.slice(at, to - at)
        at = to


@contextmanager
def collector_off() -> Iterator[None]:
    """Operators make many small objects and no cycles; the worker, which other tasks use after
    this one, gets its collector back."""
    was = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if was:
            gc.enable()


#: What this Python worker remembers from task to task, by key, and the keys that the task at hand asked for.
_kept: dict = {}
_used: set = set()


def held(make: Callable, *args):
    """``make(*args)`` once in a Python worker: later tasks get it again with what it remembers, until a
    task that does not ask for it starts in the worker (``begin``, then ``let_go``)."""
    key = (make, args)
    _used.add(key)
    if key not in _kept:
        let_go()
        _kept[key] = make(*args)
    return _kept[key]


def begin() -> None:
    """A task starts: it has asked for nothing yet."""
    _used.clear()


def let_go() -> None:
    """Forget what the task at hand has not asked for, and give the memory back."""
    old = [k for k in _kept if k not in _used]
    for k in old:
        del _kept[k]
    if old:
        gc.collect()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (OSError, AttributeError):  # not the GNU library
            pass


#: Bytes of a written table up to which Spark may broadcast it: some 30,000 rows of distinct longs.
SMALL = 256 << 10


def by_shuffle(df: DataFrame, source: DataFrame | None = None) -> DataFrame:
    """A side of a join that grows with the input: not broadcast unless the written table that it comes
    from (``source``, or itself) is SMALL, whatever the session's threshold. The driver would have to
    build and send hash tables that are many times larger than their Parquet files."""
    path = getattr(df if source is None else source, "shared_path", None)
    if path is None:
        return df.hint("merge")
    spark = df.sparkSession
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    size = where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where).getLength()
    return df.hint("merge") if size > SMALL else df


def arrow_map(df: DataFrame, make: Callable[[], Callable[[dict[str, list]], dict[str, list]]], schema: str) -> DataFrame:
    """mapInArrow by columns: ``make()`` runs once per task and returns a function from a dict of
    Python lists (see ``portions``) to a dict of columns named as in ``schema``."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    target = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with collector_off():
            begin()
            work = make()
            let_go()
            for batch in batches:
                for part in portions(batch):
                    out = work({n: c.to_pylist() for n, c in zip(part.schema.names, part.columns)})
                    yield pa.RecordBatch.from_arrays(
                        [c if isinstance(c := out[f.name], pa.Array) else pa.array(c, f.type) for f in target], schema=target
                    )

    return df.mapInArrow(run, schema)


def text_of(docs: DataFrame, *extra: str) -> DataFrame:
    """doc_id and text only, null text as empty; other columns, whatever their names, go."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"), *extra)


class _Later:
    """The place of a result that is being worked out."""

    __slots__ = ("unit", "result")

    def __init__(self, unit: str) -> None:
        self.unit = unit


class _Known(dict):
    """Results by unit; a unit that is missing gets a place and joins ``open``."""

    def __init__(self) -> None:
        self.open: list[_Later] = []

    def __missing__(self, unit: str) -> _Later:
        place = self[unit] = _Later(unit)
        self.open.append(place)
        return place


class Units:
    """Results by unit of text, worked out once while remembered.

    ``solve`` maps a list of distinct units to a list of results. Nearly all units are a single
    space and a word, or what else stands between two spaces; texts are cut at spaces for these,
    and kept by what follows the space. A text with other white space beside a space, or at its
    ends, is cut by ``UNIT``. When more than ``most`` units are held the older half goes; units
    over ``longest`` characters go after their batch.
    """

    def __init__(self, solve: Callable[[list[str]], list], most: int = 500_000, longest: int = 64) -> None:
        self.solve, self.most, self.longest = solve, most, longest
        # by what follows a space, and by whole units: first words of texts, and those cut by UNIT
        self.after_space, self.known = _Known(), _Known()

    def of(self, texts: list[str]) -> list[list]:
        """The results of the units of each text, in order."""
        after, whole = self.after_space, self.known
        rows = [list(map(after.__getitem__, t.split(" "))) for t in texts]
        ragged = {p for p in after.open if not (u := p.unit) or u[0] in WHITE_SPACE or u[-1] in WHITE_SPACE}
        for k, text in enumerate(texts):
            if ragged and not ragged.isdisjoint(x for x in rows[k] if type(x) is _Later):
                rows[k] = list(map(whole.__getitem__, UNIT.findall(text)))
            else:
                rows[k][0] = whole[text.split(" ", 1)[0]]
        for held in (after, whole):
            now = [p for p in held.open if p not in ragged] if held is after else held.open
            if now:
                for p, result in zip(now, self.solve([f" {p.unit}" for p in now] if held is after else [p.unit for p in now])):
                    p.result = held[p.unit] = result
        out = [[x.result if type(x) is _Later else x for x in row] for row in rows]
        for held in (after, whole):
            for p in held.open:
                if len(p.unit) > self.longest or p in ragged:
                    del held[p.unit]
            held.open.clear()
            if len(held) > self.most:
                for u in list(islice(held, len(held) // 2)):
                    del held[u]
        return out


def split_units(units: list[str], split: Callable[[str], list[str]]) -> tuple[list[str], list[str], list[int]]:
    """Pieces of units by a splitting pattern: the units in the order taken, all their pieces, and
    the place after the last piece of each unit. Units that start with white space and end without
    follow one another as in a text, so one pass splits them all."""
    flags = [u[0] in WHITE_SPACE and u[-1] not in WHITE_SPACE for u in units]
    plain = [u for u, f in zip(units, flags) if f]
    order = plain + [u for u, f in zip(units, flags) if not f]
    pieces = split("".join(plain))
    for u in order[len(plain) :]:
        pieces += split(u)
    unit_ends = np.cumsum(np.fromiter(map(len, order), np.int64, len(order)))
    piece_ends = np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces)))
    return order, pieces, (np.searchsorted(piece_ends, unit_ends) + 1).tolist()


def bound(value, use: Callable):
    """``use`` of a column evaluated once: a lambda that names an outer expression would evaluate
    it again for each element."""
    return F.get(F.transform(F.array(value), use), F.lit(0))
