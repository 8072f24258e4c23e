"""The searches over DataFrames of problems.

``solve`` runs a kernel over Arrow batches: narrow, no shuffle, bounded by a batch.
``brute`` and ``relational`` say the same with joins and aggregates that Catalyst
sees. A problem row has ``vols`` (array<array<bigint>>) and, after ``with_target``,
``t`` and ``alpha``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from obscura.functions import cost
from obscura.operators import kernels
from obscura.sources.sinks import removed, settled

SOLUTION = "levels array<int>, feasible boolean, visited bigint, exact boolean, saturated int"
_ARROW = pa.schema([("levels", pa.list_(pa.int32())), ("feasible", pa.bool_()), ("visited", pa.int64()), ("exact", pa.bool_()), ("saturated", pa.int32())])


def with_target(problems: DataFrame, t: int | Column, alpha: float = 0.5) -> DataFrame:
    return problems.withColumn("t", (t if isinstance(t, Column) else F.lit(t)).cast("bigint")).withColumn("alpha", F.lit(float(alpha)))


#: Methods that run over a whole batch at a time, with the greatest t for which they do.
MANY = {"hillclimb": kernels.EXACT, "start": kernels.EXACT, "min_cost_dominance": kernels.EXACT, "min_domain_dp": kernels.EXACT / 2**30, "multistep_1": 2.0**20, "multistep_2": 2.0**20}
#: Volumes that are solved at a time.
AT_ONCE = 1 << 18


def _runs(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Places of runs of ``size`` entries from ``begin``, one after the other."""
    return np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(size.sum())


def _flat(lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entries of lists of lists, entries of each inner list, inner lists of each row."""
    m = lists.value_lengths().fill_null(0).to_numpy().astype(np.int64)
    inner = lists.flatten()
    return inner.flatten().to_numpy(), inner.value_lengths().to_numpy().astype(np.int64), m


def packed(flat: np.ndarray, sizes: np.ndarray, m: np.ndarray) -> pa.Array:
    """Lists of lists as ``_flat`` gives them, each row as bytes: entries of each inner list, then all entries, of eight bytes each."""
    of = np.repeat(np.arange(len(m)), m)
    n = np.bincount(of, sizes, len(m)).astype(np.int64)
    begin = np.cumsum(m + n) - (m + n)
    out = np.empty(int((m + n).sum()), np.int64)
    out[_runs(begin, m)] = sizes
    out[_runs(begin + m, n)] = flat if flat.dtype == np.int64 else flat.astype(float).view(np.int64)
    ends = np.r_[begin, len(out)].astype(np.int32) * 8
    return pa.Array.from_buffers(pa.binary(), len(m), [None, pa.py_buffer(ends), pa.py_buffer(out)])


def _words(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of a packed column, and where the rows begin and the last one ends."""
    ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) // 8
    data = column.buffers()[2]
    return np.frombuffer(data, np.int64, data.size // 8), ends


def unpacked(column: pa.Array, m: np.ndarray, kind=np.int64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``packed`` again as ``_flat``."""
    data, ends = _words(column)
    sizes = data[_runs(ends[:-1], m)]
    return data[_runs(ends[:-1] + m, np.diff(ends) - m)].view(kind), sizes, m


def _problems(rows: pa.RecordBatch, name: str = "vols") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if name in rows.schema.names and not pa.types.is_binary(rows.schema.field(name).type):
        return _flat(rows.column(name))
    return unpacked(rows.column(name), rows.column("m").to_numpy().astype(np.int64), np.int64 if name == "vols" else float)


def _lists(rows: pa.RecordBatch, name: str) -> list:
    """Lists of lists of a column, packed or not."""
    if not pa.types.is_binary(rows.schema.field(name).type):
        return rows.column(name).to_pylist()
    flat, sizes, m = _problems(rows, name)
    inner = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)], pa.int32()), pa.array(flat))
    return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(m)], pa.int32()), inner).to_pylist()


def _picked(rows: pa.RecordBatch, levels: pa.Array) -> pa.Array:
    """Volumes of the chosen levels."""
    flat, sizes, m = _problems(rows)
    return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(m)], pa.int32()), pa.array(flat[np.cumsum(sizes) - sizes + levels.flatten().to_numpy()]))


def _solved_many(rows: pa.RecordBatch, name: str, ents: str | None) -> list[pa.Array]:
    """Solution columns of a batch."""
    flat, sizes, m = _problems(rows)
    weights = _problems(rows, ents)[0] if ents else None
    first, at = np.cumsum(m) - m, np.cumsum(sizes) - sizes
    t, alpha = rows.column("t").to_numpy().astype(float), rows.column("alpha").to_numpy()
    if (t < 1).any():
        raise ValueError("t must be at least 1")
    n = rows.num_rows
    levels, feasible, visited, saturated = np.zeros(len(sizes), np.int32), np.ones(n, bool), np.zeros(n, np.int64), np.zeros(n, np.int32)
    todo = (m > 0) & (t > 1)
    if name in ("min_cost_dominance", "min_domain_dp"):
        search = kernels.least_cost_many if name == "min_cost_dominance" else kernels.least_domain_many
        term = np.flatnonzero(np.repeat(todo, m))
        own = sizes[term]
        item = _runs(at[term], own)
        if len(term):
            r = kernels.Ragged(flat[item], own, m[todo], t[todo], alpha[todo], None if weights is None else weights[item])
            levels[term], feasible[todo], visited[todo] = search(r)
    else:
        for size in np.unique(m[todo]).tolist():
            mine = np.flatnonzero((m == size) & todo)
            path = first[mine][:, None] + np.arange(size)
            own = sizes[path]
            place = at[path][:, :, None] + np.minimum(np.arange(own.max()), own[:, :, None] - 1)
            args = flat[place].astype(float), own, t[mine], alpha[mine]
            found = kernels.ball_many(*args, int(name[-1])) if name.startswith("multistep") else kernels.descent_many(*args, name == "hillclimb")
            levels[path], feasible[mine], visited[mine], saturated[mine] = found
    ends = np.concatenate([[0], np.cumsum(m)]).astype(np.int32)
    return [pa.ListArray.from_arrays(pa.array(ends), pa.array(levels)), pa.array(feasible), pa.array(visited), pa.array(np.ones(n, bool)), pa.array(saturated)]


def _parts(rows: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """A batch in slices of some ``AT_ONCE`` volumes, of one row at least."""
    lists = rows.column("vols")
    if pa.types.is_binary(lists.type):
        ends = _words(lists)[1]
        upto = ends[1:] - ends[0]
    else:
        each = lists.value_lengths().fill_null(0).to_numpy().astype(np.int64)
        upto = np.concatenate([[0], np.cumsum(lists.flatten().value_lengths().to_numpy())])[np.cumsum(each)]
    low = 0
    while low < rows.num_rows:
        done = upto[low - 1] if low else 0
        high = max(low + 1, int(np.searchsorted(upto, done + AT_ONCE, "right")))
        yield rows.slice(low, high - low)
        low = high


def _solved_one_by_one(rows: pa.RecordBatch, names: list[str], ents: str | None, options: dict) -> list[pa.Array]:
    more = _lists(rows, ents) if ents else [None] * rows.num_rows
    found = []
    for name, vols, t, alpha, e in zip(names, _lists(rows, "vols"), rows.column("t").to_pylist(), rows.column("alpha").to_pylist(), more, strict=True):
        found.append(kernels.solve(name, kernels.Scale(vols, t, alpha, e), **options))
    return [pa.array([getattr(f, n) if n != "levels" else list(f.levels) for f in found], _ARROW.field(n).type) for n in _ARROW.names]


def solve(problems: DataFrame, method: str | Column, keys: tuple[str, ...] = ("doc_id", "seg_no"), ents: str | None = None, keep: tuple[str, ...] = (), picked: bool = False, **options) -> DataFrame:
    """keys and the solution of every problem by a method of ``kernels.ENGINES``.

    A column as ``method`` names the method of each problem, and comes back as ``engine``.
    The columns ``keep`` of the problem come back beside its solution, and with ``picked`` the chosen volumes.
    ``vols`` and ``ents`` may be ``packed``, which spares Spark the lists; then ``m`` must be there too.
    """
    if isinstance(method, str) and method not in kernels.ENGINES:
        raise ValueError(f"unknown method {method}")
    each = () if isinstance(method, str) else ("engine",)
    keys = tuple(dict.fromkeys([*keys, *keep]))
    if each:
        problems = problems.withColumn("engine", method)
    name = None if each else method
    bytes_ = dict(problems.dtypes)["vols"] == "binary"
    need = list(dict.fromkeys([*keys, *(["m"] if bytes_ else []), "vols", "t", "alpha", *([ents] if ents else []), *each]))
    kinds = dict(problems.dtypes)
    most = MANY.get(name, 0.0) if not options and (not ents or name == "min_cost_dominance") else 0.0

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows in _parts(batch):
                if max(rows.column("t").to_pylist(), default=0) <= most:
                    columns = _solved_many(rows, name, ents)
                else:
                    columns = _solved_one_by_one(rows, rows.column("engine").to_pylist() if each else [name] * rows.num_rows, ents, options)
                own = [_picked(rows, columns[0])] if picked else []
                yield pa.RecordBatch.from_arrays([*(rows.column(k) for k in (*keys, *each)), *columns, *own], names=[*keys, *each, *_ARROW.names, *(["picked"] if picked else [])])

    return problems.select(*need).mapInArrow(run, ", ".join(f"{k} {kinds[k]}" for k in (*keys, *each)) + ", " + SOLUTION + (", picked array<bigint>" if picked else ""))


def solved(problems: DataFrame, method: str, keys: tuple[str, ...] = ("doc_id", "seg_no"), more: tuple[str, ...] = ()) -> DataFrame:
    """``measured`` for the solutions of one method: m, t, alpha, volumes that are not packed and ``more`` pass the kernel beside them, without a join."""
    bytes_ = dict(problems.dtypes)["vols"] == "binary"
    return priced(solve(problems, method, keys, keep=("m", *([] if bytes_ else ["vols"]), "t", "alpha", *more), picked=True))


def measured(problems: DataFrame, solutions: DataFrame, keys: tuple[str, ...] = ("doc_id", "seg_no")) -> DataFrame:
    """Problems joined with their solutions, the chosen volumes, domain, entropy and costs."""
    return priced(problems.join(solutions, list(keys)))


def priced(both: DataFrame) -> DataFrame:
    """The chosen volumes, domain, entropy and costs of problems beside their solutions."""
    if "picked" not in both.columns:
        both = both.withColumn("picked", cost.picked(F.col("levels"), F.col("vols")))
    t, a, m = F.col("t"), F.col("alpha"), F.size("picked")
    sums = both.withColumn("h", cost.total_units(F.col("picked"))).withColumn("q", cost.local_units(F.col("picked"), t, a))
    return sums.select(
        "*",
        cost.domain_size(F.col("picked")).alias("domain"),
        (F.col("h") / cost.UNIT).alias("h_total"),
        cost.wide(F.col("h"), t, a, m).alias("cost_global"),
        (F.col("q") / cost.UNIT).alias("cost_local"),
        cost.rated(F.col("h"), F.col("q"), t, a, m).alias("cost"),
    ).drop("h", "q")


def _round(df: DataFrame, i: int) -> DataFrame:
    """Extend every state by the choices of term ``i``; problems of fewer terms pass."""
    levels = F.when(F.col("m") > i, F.sequence(F.lit(0), F.size(F.get("vols", F.lit(i))) - 1)).otherwise(F.array(F.lit(-1)))
    wide = df.withColumn("l", F.explode(levels))
    v = F.when(F.col("l") >= 0, F.get(F.get("vols", F.lit(i)), F.col("l")).cast("double")).otherwise(F.lit(1.0))
    return (
        wide.withColumn("v", v)
        .withColumn("levels", F.when(F.col("l") >= 0, F.concat("levels", F.array("l"))).otherwise(F.col("levels")))
        .withColumn("product", F.least(F.col("product") * F.col("v"), F.lit(cost.CEILING)))
        .withColumn("h", F.when(F.col("l") >= 0, F.col("h") + cost.units(F.log2("v"))).otherwise(F.col("h")))
        .withColumn("q", F.when(F.col("l") >= 0, F.col("q") + cost.units((1 - F.col("alpha")) / F.col("m") * F.pow(F.log2("v") - F.col("mu"), F.lit(2.0)))).otherwise(F.col("q")))
    )


def _states(problems: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    return problems.select(
        *dict.fromkeys([*keys, "m", "vols", "t", "alpha"]), F.array().cast("array<int>").alias("levels"), F.lit(1.0).alias("product"), F.lit(0).cast("bigint").alias("h"), F.lit(0).cast("bigint").alias("q"),
        (F.log2(F.col("t").cast("double")) / F.col("m")).alias("mu"),
    )


def _final_cost() -> Column:
    return cost.rated(F.col("h"), F.col("q"), F.col("t"), F.col("alpha"), F.col("m"))


def brute(problems: DataFrame, objective: str, terms: int, keys: tuple[str, ...] = ("doc_id", "seg_no")) -> DataFrame:
    """Every combination of levels of problems of at most ``terms`` terms, then the best; the exhaustive baseline."""
    states = _states(problems, keys)
    for i in range(terms):
        states = _round(states, i)
    value = F.col("product") if objective == "domain" else _final_cost()
    return _best(states, value, keys)


def relational(problems: DataFrame, objective: str, keys: tuple[str, ...] = ("doc_id", "seg_no")) -> DataFrame:
    """The same optimum of problems of any number of terms, in joins and aggregates.

    Terms are taken together two by two, then these pairs, and so on: as many rounds as
    the largest number of terms has bits. A block of terms keeps, for each product,
    the state of least local cost, ties by levels; states that, with the least that the
    other terms can cost, exceed the start, the roots or one climbing term, or, for the least domain, all but the least product that reaches t,
    are dropped. Each round is written once.
    """
    own = problems.select(*dict.fromkeys([*keys, "vols", "t", "alpha"]))
    own = own.withColumn("m", F.size("vols")).where("m > 0")
    t, alpha, m = F.col("t"), F.col("alpha"), F.col("m")

    mean = F.log2(t.cast("double")) / m
    local = lambda v: cost.units((1 - alpha) / m * F.pow(F.log2(v.cast("double")) - mean, F.lit(2.0)))

    def price(levels: Column) -> Column:
        chosen = cost.picked(levels, F.col("vols"))
        value = cost.rated(cost.total_units(chosen), cost.local_units(chosen, t, alpha), t, alpha, m)
        return F.when(cost.domain_size(chosen) >= t, value).otherwise(F.lit(float("inf")))

    def alone(v: Column) -> Column:
        """Least cost of climbing one term alone."""
        prices = F.transform(F.filter(v, lambda x: x >= t), lambda x: cost.rated(cost.units(F.log2(x.cast("double"))), F.col("unclimbed") - local(F.get(v, F.lit(0))) + local(x), t, alpha, m))
        return F.coalesce(F.array_min(prices), F.lit(float("inf")))

    top = F.transform("vols", lambda v: (F.size(v) - 1).cast("int"))
    add = lambda f: F.aggregate("vols", F.lit(0).cast("bigint"), lambda a, v: a + f(v))
    least = lambda v: F.array_min(F.transform(v, local))
    own = own.withColumn("unclimbed", add(lambda v: local(F.get(v, F.lit(0))))).withColumn("floor", add(least))
    bound = F.least(price(cost.least_upper(F.col("vols"), t)), price(top), F.array_min(F.transform("vols", alone))) if objective == "cost" else F.lit(0.0)
    base = settled(own.withColumn("bound", bound), "problems")
    rounds = max(0, (base.agg(F.max("m")).first()[0] or 1) - 1).bit_length()
    ids = [*keys, "m", "t", "alpha", "bound", "floor"]
    term = base.select(*ids, F.posexplode("vols").alias("block", "path")).select(*ids, "block", least(F.col("path")).alias("low"), F.posexplode("path").alias("level", "v"))
    states = term.select(*ids, "block", "low", F.array(F.col("level")).alias("levels"), F.col("v").cast("double").alias("product"), cost.units(F.log2(F.col("v").cast("double"))).alias("h"), local(F.col("v")).alias("q"))
    over = F.greatest(F.lit(0.0), F.col("h") / cost.UNIT - F.log2(t.cast("double")))
    rank = F.struct(F.col("q") if objective == "cost" else F.lit(0).cast("bigint"), F.col("levels"), F.col("h"), F.col("q").alias("q_"))

    def fewer(wide: DataFrame) -> DataFrame:
        if objective == "cost":
            wide = wide.where((F.col("floor") - F.col("low") + F.col("q")) / cost.UNIT + alpha / (m * m) * over * over <= F.col("bound") + 1e-8)
        one = wide.groupBy(*ids, "block", "low", "product").agg(F.min(rank).alias("b"))
        one = one.select(*ids, "block", "low", "product", F.col("b.levels").alias("levels"), F.col("b.h").alias("h"), F.col("b.q_").alias("q"))
        if objective == "domain":  # of the products that reach t a block needs the least alone
            done = F.min(F.when(F.col("product") >= t, F.col("product"))).over(Window.partitionBy(*keys, "block"))
            one = one.withColumn("done", done).where((F.col("product") < t) | (F.col("product") == F.col("done"))).drop("done")
        return one

    states = settled(fewer(states), "states")
    for _ in range(rounds):
        left = states.where("block % 2 = 0").withColumn("block", (F.col("block") / 2).cast("int"))
        right = states.where("block % 2 = 1").select(*keys, (F.col("block") / 2).cast("int").alias("block"), F.col("low").alias("low2"), F.col("levels").alias("l2"), F.col("product").alias("p2"), F.col("h").alias("h2"), F.col("q").alias("q2"))
        both = left.join(right, [*keys, "block"], "left")
        wide = both.select(
            *ids, "block", (F.col("low") + F.coalesce("low2", F.lit(0))).alias("low"), F.when(F.col("l2").isNull(), F.col("levels")).otherwise(F.concat("levels", "l2")).alias("levels"),
            F.least(F.col("product") * F.coalesce("p2", F.lit(1.0)), F.lit(cost.CEILING)).alias("product"),
            (F.col("h") + F.coalesce("h2", F.lit(0))).alias("h"), (F.col("q") + F.coalesce("q2", F.lit(0))).alias("q"),
        )
        merged = settled(fewer(wide), "states")
        removed(states)
        states = merged
    value = F.col("product") if objective == "domain" else cost.rated(F.col("h"), F.col("q"), t, alpha, m)
    best = states.where(F.col("product") >= t).groupBy(*keys).agg(F.min(F.struct(value.alias("value"), F.col("levels"))).alias("b"))
    return base.join(best, list(keys), "left").select(*keys, F.coalesce("b.levels", top).alias("levels"), F.col("b").isNotNull().alias("feasible"))


def numbered(df: DataFrame, key: str) -> DataFrame:
    """``df`` with ``n``, the place of each row in the order of ``key``, from 0.

    Rows are dealt out by ranges of the key; only a count for each range meets in one place.
    """
    parts = settled(df.repartitionByRange(F.col(key)).sortWithinPartitions(key).withColumn("__part", F.spark_partition_id()), "ranges")
    sizes = parts.groupBy("__part").agg(F.count(F.lit(1)).alias("__size"))
    before = sizes.select("__part", (F.sum("__size").over(Window.orderBy("__part")) - F.col("__size")).alias("__before"))
    own = F.row_number().over(Window.partitionBy("__part").orderBy(key)) - 1
    return parts.withColumn("__own", own).join(F.broadcast(before), "__part").withColumn("n", F.col("__before") + F.col("__own")).drop("__part", "__own", "__before")


def _best(states: DataFrame, value: Column, keys: tuple[str, ...]) -> DataFrame:
    ranked = states.withColumn("value", value)
    good = F.when(F.col("product") >= F.col("t"), F.struct("value", "levels"))
    top = ranked.groupBy(*keys).agg(F.min(good).alias("b"), F.first("vols").alias("vols"))
    return top.select(*keys, F.coalesce("b.levels", F.transform("vols", lambda v: (F.size(v) - 1).cast("int"))).alias("levels"), F.col("b").isNotNull().alias("feasible"))


def canonical(problems: DataFrame) -> DataFrame:
    """(vols, t, alpha, m, copies): distinct problems up to the order and names of terms."""
    return problems.withColumn("vols", F.sort_array("vols")).groupBy("vols", "t", "alpha", "m").agg(F.count(F.lit(1)).alias("copies"))
