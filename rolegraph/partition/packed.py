"""Counts of large verbs on their way to a kernel: packed by columns, whole strings kept in dictionaries."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from rolegraph.partition.state import State

PACKED = "verb string, body binary"
#: Rows packed at a time.
ROWS = 1 << 19
CODES = ("cluster", "head", "pos")


def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (verb, cluster, head, pos, n) as bodies, each of one verb."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) >= ROWS:
            yield from bodies(pa.Table.from_batches(held))
            held = []
    if held:
        yield from bodies(pa.Table.from_batches(held))


def bodies(table: pa.Table) -> Iterator[pa.RecordBatch]:
    verbs = table.column("verb").combine_chunks().dictionary_encode()
    code = verbs.indices.to_numpy(zero_copy_only=False)
    rows = table.select([*CODES, "n"])
    for k, verb in enumerate(verbs.dictionary.to_pylist()):
        one = rows.take(pa.array(np.flatnonzero(code == k)))
        columns = [one.column(c).combine_chunks().dictionary_encode() for c in CODES]
        whole = pa.RecordBatch.from_arrays([*columns, one.column("n").combine_chunks()], names=[*CODES, "n"])
        heads = columns[1].indices.fill_null(-1).to_numpy(zero_copy_only=False)
        whole = whole.take(pa.array(np.argsort(heads, kind="stable")))  # runs of one head and its tag take little room
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, whole.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
            out.write_batch(whole)
        yield pa.RecordBatch.from_arrays([pa.array([verb], pa.string()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["verb", "body"])


def held_by_verb(kernel: Callable[[str, list[bytes]], list[tuple]], table: Callable[[list[tuple]], pa.RecordBatch]):
    """The kernel over bodies in order of verb; one verb at a time is held."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[bytes] = []
        mine = None
        for batch in batches:
            for verb, body in zip(batch.column("verb").to_pylist(), batch.column("body"), strict=True):
                if held and verb != mine:
                    yield table(kernel(mine, held))
                    held = []
                mine = verb
                held.append(body.as_py())
        if held:
            yield table(kernel(mine, held))

    return run


def summed(key: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different keys, ascending, and the sums of their counts."""
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])[: len(key)])
    return key[first], np.add.reduceat(n[order], first) if len(first) else n[:0]


def unpack(verb: str, held: list[bytes], similarity: str, layers: tuple[str, ...]) -> State:
    """The state of a verb from its bodies, which are given up as they are read."""
    codes: dict[str, list[pa.DictionaryArray]] = {c: [] for c in CODES}
    counts: list[np.ndarray] = []
    while held:
        batch = pa.ipc.open_stream(held.pop()).read_next_batch()
        for c in CODES:
            codes[c].append(batch.column(c))
        counts.append(batch.column("n").to_numpy(zero_copy_only=False).astype(np.int64))
    n = np.concatenate(counts)
    del counts

    def numbered(c: str) -> tuple[np.ndarray, list[str] | int]:
        one = pa.chunked_array(codes.pop(c)).unify_dictionaries()
        names = one.chunk(0).dictionary
        return np.concatenate([x.indices.fill_null(-1).to_numpy(zero_copy_only=False) for x in one.chunks]), names.to_pylist() if c == "cluster" else len(names)

    who, names = numbered("cluster")
    order = sorted(range(len(names)), key=lambda i: names[i].encode())  # as Spark sorts strings
    place = np.empty(len(names), np.int64)
    place[order] = np.arange(len(names))
    who = place[who]
    state = State.__new__(State)
    state.verb = verb
    state.start([names[i] for i in order], np.bincount(who, n, len(names)), similarity, layers)
    for layer, column in (("lex", "head"), ("pos", "pos")):
        value, _ = numbered(column)
        some = value >= 0
        key, count = summed(value[some].astype(np.int64) * len(names) + who[some], n[some])
        at, mine = np.divmod(key, len(names))
        state.hold(layer, mine, at, count.astype(float))
    empty = np.zeros(0, int)
    state.hold("frame", empty, empty, np.zeros(0))
    return state
