"""Equal tuples become one, their sets united: three ways to the same answer."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from annoprop.model import ann

#: Bytes of a large set's text that are made at once.
PIECE_BYTES = 4 << 20


def union_sets(column: str) -> Column:
    """Aggregate: the union of the sets in a group."""
    return F.array_sort(F.array_distinct(F.flatten(F.collect_set(column))))


def hash_merge(df: DataFrame, outs: tuple[str, ...]) -> DataFrame:
    """Nested rows grouped by all outputs: one shuffle, no order.

    A tuple's companions are gathered together, each distinct combination
    once; a tuple of one row with short sets leaves as it came.
    """
    if len(outs) == 1:
        return df.groupBy(*outs).agg(union_sets(ann(outs[0])).alias(ann(outs[0])))
    met = df.groupBy(*outs).agg(F.collect_set(F.struct(*[F.col(ann(o)) for o in outs])).alias("_met"))
    alone = F.size("_met") == 1

    def merged(o: str) -> Column:
        first, every = F.col("_met")[0][ann(o)], F.col(f"_met.{ann(o)}")
        return F.when(alone & (F.size(first) <= 1), first).otherwise(F.array_sort(F.array_distinct(F.flatten(every))))

    return met.select(*[c for o in outs for c in (F.col(o), merged(o).alias(ann(o)))])


def lean_merge(df: DataFrame, outs: tuple[str, ...]) -> DataFrame:
    """As :func:`hash_merge`, for tuples that nearly all come from one row.

    Rows are shuffled once, as they are; one that is alone in its tuple leaves
    as it came, only the others are gathered. Nothing is combined before the
    shuffle, so this isn't for tuples that many rows make.
    """
    rows = df.repartition(*[F.col(o) for o in outs]).withColumn("_n", F.count(F.lit(1)).over(Window.partitionBy(*outs)))
    sets = {ann(o): F.when(F.size(ann(o)) <= 1, F.col(ann(o))).otherwise(F.array_sort(F.array_distinct(ann(o)))) for o in outs}
    alone = rows.filter("_n = 1").drop("_n").withColumns(sets)
    return alone.select(*[c for o in outs for c in (o, ann(o))]).unionByName(hash_merge(rows.filter("_n > 1").drop("_n"), outs))


def hash_merge_scalar(df: DataFrame, outs: tuple[str, ...]) -> DataFrame:
    """As :func:`hash_merge`, for rows with one annotation or null per output."""
    sets = [F.array_sort(F.collect_set(ann(o))).alias(ann(o)) for o in outs]
    return df.groupBy(*outs).agg(*sets).select(*[c for o in outs for c in (o, ann(o))])


def long_merge(df: DataFrame, outs: tuple[str, ...], once: bool = True) -> DataFrame:
    """(outs, attr, ann), each ``once``: for sets too large for an array in one row."""
    cells = F.array(*[F.struct(F.lit(o).alias("attr"), F.col(ann(o)).alias("anns")) for o in outs])
    rows = df.select(*outs, F.explode(cells).alias("_c")).select(*outs, "_c.attr", F.explode("_c.anns").alias("ann"))
    return rows.distinct() if once else rows


def long_to_nested(tuples: DataFrame, long: DataFrame, outs: tuple[str, ...]) -> DataFrame:
    """Sets of long form back in the rows of ``tuples`` (which also has those without sets)."""
    nothing = tuples.select(*outs, F.lit(None).cast("string").alias("attr"), F.lit(None).cast("string").alias("ann"))
    rows = long.select(*outs, "attr", "ann").unionByName(nothing)
    sets = [F.array_sort(F.collect_set(F.when(F.col("attr") == o, F.col("ann")))).alias(ann(o)) for o in outs]
    return rows.groupBy(*outs).agg(*sets).select(*[c for o in outs for c in (o, ann(o))])


def one_pass(df: DataFrame, outs: tuple[str, ...], ordered: bool = False) -> DataFrame:
    """Rows with one annotation or null per output, merged in a single pass over sorted rows.

    ``ordered``: the rows are range-sorted by the outputs already. A run of
    equal tuples may go over from one batch to the next; only the open run is
    kept.
    """
    rows = df if ordered else df.repartition(*[F.col(o) for o in outs]).sortWithinPartitions(*outs)
    names = [c for o in outs for c in (o, ann(o))]
    rows = rows.select(*names)
    schema = ", ".join(f"`{f.name}` {'array<string>' if f.name.endswith('__ann') else f.dataType.simpleString()}" for f in rows.schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_key, open_sets, kinds = None, None, None
        for batch in batches:
            kinds = kinds or [pa.list_(pa.string()) if i % 2 else batch.schema.field(i).type for i in range(batch.num_columns)]
            done: list[tuple] = []
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                key = row[::2]
                if key != open_key:
                    if open_key is not None:
                        done.append((open_key, open_sets))
                    open_key, open_sets = key, tuple(set() for _ in outs)
                for s, x in zip(open_sets, row[1::2]):
                    if x is not None:
                        s.add(x)
            if done:
                yield _batch(done, names, kinds)
        if open_key is not None:
            yield _batch([(open_key, open_sets)], names, kinds)

    return rows.mapInArrow(run, schema)


def _batch(done: list[tuple], names: list[str], kinds: list[pa.DataType]) -> pa.RecordBatch:
    columns = []
    for k in range(len(names) // 2):
        columns.append(pa.array([key[k] for key, _ in done], kinds[2 * k]))
        columns.append(pa.array([sorted(sets[k]) for _, sets in done], kinds[2 * k + 1]))
    return pa.RecordBatch.from_arrays(columns, names)


def long_text(heads: DataFrame, long: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """Keys, each followed by its set in ``long`` as text (sorted, joined by ``|``), then what else ``heads``, a row for each group, has.

    ``long`` has (keys, attr, ann) and may repeat rows. No set is ever an
    array: rows are range-sorted, neighbours become pieces of text, and a
    group's pieces follow one another into one buffer. What is held of a group
    is its text alone; a projection after this would hold it once more.
    """
    rows = long.select(*keys, "attr", "ann").repartitionByRange(*keys, "attr", "ann").sortWithinPartitions(*keys, "attr", "ann")
    kept = [c for c in heads.columns if c not in keys]
    kinds = {f.name: f.dataType.simpleString() for f in heads.schema}
    of_keys = [f"`{k}` {kinds[k]}" for k in keys]
    pieces = rows.mapInArrow(_pieces(len(keys)), ", ".join([*of_keys, "attr string", "_first string", "_text string"]))
    nothing = [F.lit(None).cast("string").alias(c) for c in ("attr", "_first", "_text")]
    both = heads.select(*keys, *nothing, *kept).unionByName(pieces, allowMissingColumns=True)
    line = both.repartition(*[F.col(k) for k in keys]).sortWithinPartitions(*keys, F.col("attr").asc_nulls_first(), "_first")
    schema = ", ".join([*[x for k, d in zip(keys, of_keys) for x in (d, f"`{k}__anns` string")], *[f"`{c}` {kinds[c]}" for c in kept]])
    return line.mapInArrow(_texts(len(keys)), schema)


def _group(values: tuple) -> tuple:
    """Group keys as values that equal themselves."""
    return tuple("NaN" if x != x else x for x in values)


def _pieces(n: int):
    limit = PIECE_BYTES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place, found, size, last = None, [], 0, None

        def piece(schema: pa.Schema) -> pa.RecordBatch:
            columns = [pa.array([x], schema.field(i).type) for i, x in enumerate((*place[1], place[2]))]
            columns += [pa.array([found[0]], pa.string()), pa.array(["|".join(found)], pa.string())]
            return pa.RecordBatch.from_arrays(columns, [*schema.names[: n + 1], "_first", "_text"])

        schema = None
        for batch in batches:
            schema = batch.schema
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                here = (_group(row[:n]), row[n])
                if place is None or here != (place[0], place[2]):
                    if found:
                        yield piece(schema)
                    place, found, size, last = (here[0], row[:n], row[n]), [], 0, None
                elif size >= limit:
                    yield piece(schema)
                    found, size = [], 0
                if row[-1] != last:
                    last = row[-1]
                    found.append(last)
                    size += len(last) + 1
        if found:
            yield piece(schema)

    return run


def _texts(n: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head, texts = None, {}

        def whole() -> pa.RecordBatch:
            names, columns = [], []
            for k, c in zip(head.schema.names[:n], head.columns):
                text = texts.pop(k)
                ends = pa.array([0, len(text)], pa.int32()).buffers()[1]
                names += [k, f"{k}__anns"]
                columns += [c, pa.StringArray.from_buffers(1, ends, pa.py_buffer(text))]
            return pa.RecordBatch.from_arrays([*columns, *head.columns[n + 3 :]], [*names, *head.schema.names[n + 3 :]])

        for batch in batches:
            for i, attr in enumerate(batch.column(n).to_pylist()):
                if attr is None:
                    if head is not None:
                        yield whole()
                    # a copy of the row, so that the batch can go
                    head = pa.RecordBatch.from_arrays([c.take(pa.array([i])) for c in batch.columns], schema=batch.schema)
                    texts = {k: bytearray() for k in batch.schema.names[:n]}
                else:
                    if texts[attr]:
                        texts[attr] += b"|"
                    texts[attr] += memoryview(batch.column(n + 2)[i].as_buffer())
        if head is not None:
            yield whole()

    return run
