"""What Parquet footers know of sorted files, read by the driver through the session's own file system."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

import numpy as np
from pyspark.sql import SparkSession

_pages: dict[str, Pages] = {}


@dataclass
class Pages:
    """First row and range of values of each page of a file."""

    first: np.ndarray
    low: np.ndarray
    high: np.ndarray


def _reader(spark: SparkSession, path: str):
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    return jvm.org.apache.parquet.hadoop.ParquetFileReader.open(jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(jvm.org.apache.hadoop.fs.Path(path), conf))


def _total(spark: SparkSession, path: str) -> tuple[str, int, int, int] | None:
    r = _reader(spark, path)
    try:
        blocks = list(r.getFooter().getBlocks())
        stats = [b.getColumns().get(0).getStatistics() for b in blocks if b.getRowCount()]
        if not stats:
            return None
        return path, sum(b.getRowCount() for b in blocks), min(s.genericGetMin() for s in stats), max(s.genericGetMax() for s in stats)
    finally:
        r.close()


def totals(spark: SparkSession, pattern: str) -> list[tuple[str, int, int, int]]:
    """(path, rows, least, greatest) of every file of one column: footers only."""
    p = spark._jvm.org.apache.hadoop.fs.Path(pattern)
    found = p.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(p)
    paths = [x.getPath().toString() for x in found] if found is not None else []
    if len(paths) < 8:
        got = [_total(spark, x) for x in paths]
    else:
        with ThreadPoolExecutor(16) as pool:
            got = list(pool.map(lambda x: _total(spark, x), paths))
    return [x for x in got if x is not None]


def pages(spark: SparkSession, file, page_rows: int) -> Pages:
    """The page index of a file (``path``, ``rows``, ``vmin``, ``vmax``), kept for the session; one page where there is none."""
    got = _pages.get(file.path)
    if got is None:
        got = _pages[file.path] = _index(spark, file.path) if file.rows > page_rows else None or Pages(np.array([0]), np.array([file.vmin]), np.array([file.vmax]))
    return got


def _table(index, head: str) -> list[list[int]]:
    """The first three numbers of every page in the text of an index, under this head; nothing where the text has another form."""
    lines = index.toString().splitlines()
    if not any(" ".join(x.split()).startswith(head) for x in lines[:2]):
        return []
    try:
        return [[int(x) for x in line.split()[1:4]] for line in lines if line.startswith("page-")]
    except ValueError:
        return []


def _index(spark: SparkSession, path: str) -> Pages | None:
    first, low, high, base = [], [], [], 0
    number = lambda x: x.getLong(x.position())
    r = _reader(spark, path)
    try:
        for b in r.getFooter().getBlocks():
            c = b.getColumns().get(0)
            values, places = r.readColumnIndex(c), r.readOffsetIndex(c)
            if values is None or places is None:
                first.append(base), low.append(c.getStatistics().genericGetMin()), high.append(c.getStatistics().genericGetMax())
            else:
                ends, rows = _table(values, "null count min max"), _table(places, "offset compressed size first row index")  # each index as one text: a call a value is many thousand calls for a large file
                if len(ends) == len(rows) == places.getPageCount():
                    first += [base + x[2] for x in rows]
                    low += [x[1] for x in ends]
                    high += [x[2] for x in ends]
                else:
                    least, most = values.getMinValues(), values.getMaxValues()
                    for i in range(places.getPageCount()):
                        first.append(base + places.getFirstRowIndex(i)), low.append(number(least.get(i))), high.append(number(most.get(i)))
            base += b.getRowCount()
    finally:
        r.close()
    return Pages(np.array(first), np.array(low), np.array(high))


def _executions(spark: SparkSession):
    return spark._jsparkSession.sharedState().statusStore()


def last_execution(spark: SparkSession) -> int:
    """Number of SQL executions that the session knows of."""
    return int(_executions(spark).executionsCount())


def _seconds(text: str) -> float:
    unit = {"ms": 1e-3, "s": 1.0, "m": 60.0, "h": 3600.0}
    n, u = text.split()[:2]
    return float(n.replace(",", "")) * unit[u]


def sort_seconds(spark: SparkSession, since: int) -> float:
    """Longest sort of a task, summed over the executions after the first ``since``; 0 where Spark has kept no metrics."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store, total = _executions(spark), 0.0
    for k in range(since, last_execution(spark)):
        got = store.executionsList(k, 1)
        if got.isEmpty():
            break
        ident = got.head().executionId()
        values = store.executionMetrics(ident)
        nodes = store.planGraph(ident).allNodes()
        for i in range(nodes.size()):
            node = nodes.apply(i)
            if node.name() != "Sort":
                continue
            for j in range(node.metrics().size()):
                m = node.metrics().apply(j)
                if m.name() == "sort time" and values.contains(m.accumulatorId()):
                    text = str(values.apply(m.accumulatorId())).split("\n")[-1]
                    total += _seconds(text.split("(")[1].split(",")[2]) if "(" in text else _seconds(text)
    return total
