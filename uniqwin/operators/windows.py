"""Forward and backward windows, kernels, answers and depths of every sequence, without a shuffle.

``seqs`` has seq_id and either text (symbols are code points) or syms (array<int>). Null or
empty sequences give no rows. Rows of one seq_id are sequences of their own. Each kernel
call takes whole sequences, so a sequence has to fit one task (``Config.row_symbols``);
``plans.distributed`` takes longer ones.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin import model
from uniqwin.functions import automaton, matches, scans, suffix_tree
from uniqwin.functions.matches import NONE
from uniqwin.functions.sequences import Batch, code_points, slices

#: Rows of a record batch that goes back to the JVM.
OUT_ROWS = 200_000

Kernel = Callable[[Batch], dict[str, np.ndarray | pa.Array]]


def symbols_column(seqs: DataFrame) -> str:
    return "syms" if "syms" in seqs.columns else "text"


def per_sequence(seqs: DataFrame, kernel: Kernel, schema: str) -> DataFrame:
    """Run a kernel over batches of sequences. It returns columns of ``schema`` with the row of the batch as "row" in place of seq_id."""
    names = [c.split()[0] for c in schema.split(",")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            ids = rows.column(0)
            for at, batch in slices(rows.column(1)):
                out = kernel(batch)
                who = ids.take(pa.array(out["row"] + at)) if len(out["row"]) else pa.array([], pa.int64())
                table = pa.RecordBatch.from_arrays([who, *(c if isinstance(c := out[k], pa.Array) else pa.array(c) for k in names[1:])], names)
                for i in range(0, table.num_rows, OUT_ROWS):
                    yield table.slice(i, OUT_ROWS)

    return seqs.select(F.col("seq_id").cast("long").alias("seq_id"), symbols_column(seqs)).mapInArrow(run, schema)


def stops_by(engine: str, batch: Batch, max_occ: int = 1) -> np.ndarray:
    """Forward stops as flat indexes, by the ranks of all suffixes at once (array), or by a tree or automaton per sequence."""
    if engine == "array":
        return matches.forward_stops(batch, max_occ)
    out = [np.zeros(0, dtype=np.int64)]
    for begin, codes in zip(batch.offsets, batch.parts(), strict=False):
        if engine == "automaton":
            stops = automaton.forward_stops(codes, max_occ)
            out.append(np.array([NONE if s is None else begin + s - 1 for s in stops], dtype=np.int64))
        elif engine == "tree" and max_occ == 1:
            length = np.array(suffix_tree.build(codes).match_lengths(), dtype=np.int64)
            stop = np.arange(len(codes)) + length
            out.append(np.where(stop < len(codes), begin + stop, NONE))
        else:
            raise ValueError(f"no engine {engine} for max_occ={max_occ}")
    return np.concatenate(out)


def _located(batch: Batch, start: np.ndarray, stop: np.ndarray) -> dict[str, np.ndarray]:
    rows = np.searchsorted(batch.offsets, start, side="right") - 1
    begin = batch.offsets[rows]
    return {"row": rows, "start": start - begin + 1, "stop": stop - begin + 1, "len": stop - start + 1}


def forward_windows(seqs: DataFrame, engine: str = "array", max_occ: int = 1, keep_missing: bool = False) -> DataFrame:
    """The shortest window from each start that occurs at most ``max_occ`` times: (seq_id, start, stop, len)."""
    if engine == "native":
        from uniqwin.operators.native import native_forward

        return native_forward(seqs, max_occ)

    def kernel(batch: Batch) -> dict:
        stops = stops_by(engine, batch, max_occ)
        at = np.arange(batch.n) if keep_missing else np.flatnonzero(stops != NONE)
        out = _located(batch, at, stops[at])
        gone = stops[at] == NONE
        return out | {"stop": pa.array(out["stop"], mask=gone), "len": pa.array(out["len"], mask=gone)}

    return per_sequence(seqs, kernel, model.WINDOWS)


def _kernels(batch: Batch, engine: str, max_occ: int) -> tuple[np.ndarray, np.ndarray]:
    stops = stops_by(engine, batch, max_occ)
    first = matches.kernel_starts(batch, stops)
    return first, stops[first]


def backward_windows(seqs: DataFrame, engine: str = "array", max_occ: int = 1) -> DataFrame:
    """The shortest window to each stop that occurs at most ``max_occ`` times: from the last kernel that stops by then."""

    def kernel(batch: Batch) -> dict:
        start = matches.backward_starts(batch, *_kernels(batch, engine, max_occ))
        at = np.flatnonzero(start != NONE)
        return _located(batch, start[at], at)

    return per_sequence(seqs, kernel, model.WINDOWS)


def kernels(seqs: DataFrame, engine: str = "array", max_occ: int = 1) -> DataFrame:
    """Windows that are rare enough while no smaller window inside of them is: (seq_id, start, stop, len)."""
    return per_sequence(seqs, lambda batch: _located(batch, *_kernels(batch, engine, max_occ)), model.WINDOWS)


def answers(seqs: DataFrame, mode: str = "leftmost", max_occ: int = 1, engine: str = "array") -> DataFrame:
    """The shortest rare windows around every position, in closed form: (seq_id, pos, start, stop, len, kind).

    ``mode``: leftmost (also for any), or all, which gives one row per answer.
    """

    def kernel(batch: Batch) -> dict:
        first, last = _kernels(batch, engine, max_occ)
        found = matches.Answers.of(batch, first, last)
        if mode == "all":
            who, start, stop = found.all()
            k = np.minimum(np.searchsorted(first, start), max(len(first) - 1, 0))
            own = (first[k] == start) & (last[k] == stop) if len(first) else np.zeros(len(start), bool)
            kind = np.where(own, 0, np.where(stop == who, 1, 2))
        else:
            who = np.arange(batch.n)
            start, stop, kind = found.leftmost()
        out = _located(batch, start, stop)
        return out | {"pos": who - batch.begins[who] + 1, "kind": pa.array(model.KINDS).take(pa.array(kind))}

    return per_sequence(seqs, kernel, model.ANSWERS)


def answers_at(seqs: DataFrame, queries: DataFrame, max_occ: int = 1, engine: str = "array") -> DataFrame:
    """Leftmost answers at the ``queries`` (seq_id, pos) only, in closed form: (seq_id, pos, start, stop, len, kind).

    Positions out of range have no row; a repeated query has one.
    """
    column = symbols_column(seqs)
    asked = queries.select("seq_id", "pos").distinct().groupBy("seq_id").agg(F.sort_array(F.collect_list("pos")).alias("asked"))
    joined = seqs.select(F.col("seq_id").cast("long").alias("seq_id"), column).join(asked, "seq_id").select("seq_id", column, "asked")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            for at, batch in slices(rows.column(1)):
                first, last = _kernels(batch, engine, max_occ)
                n = len(batch.offsets) - 1
                cells = rows.column(2).slice(at, n)
                row = np.repeat(np.arange(n), pa.compute.list_value_length(cells).to_numpy(zero_copy_only=False))
                pos = cells.flatten().to_numpy(zero_copy_only=False)
                fits = (pos >= 1) & (pos <= np.diff(batch.offsets)[row])
                row, pos = row[fits], pos[fits]
                p = batch.offsets[row] + pos - 1
                start, stop, kind = matches.Answers(first, last, p, batch.begins[p], batch.ends[p]).leftmost()
                out = _located(batch, start, stop)
                yield pa.RecordBatch.from_arrays(
                    [rows.column(0).take(pa.array(row + at)), *(pa.array(c) for c in (pos, out["start"], out["stop"], out["len"])), pa.array(model.KINDS).take(pa.array(kind))],
                    ["seq_id", "pos", "start", "stop", "len", "kind"],
                )

    return joined.mapInArrow(run, model.ANSWERS)


def depth(seqs: DataFrame, engine: str = "array") -> DataFrame:
    """How many kernels cover each position."""

    def kernel(batch: Batch) -> dict:
        return {"row": batch.rows, "pos": np.arange(batch.n) - batch.begins + 1, "depth": matches.depths(batch, *_kernels(batch, engine, 1))}

    return per_sequence(seqs, kernel, model.DEPTHS)


def depth_stats(seqs: DataFrame, engine: str = "array") -> DataFrame:
    """``stats.depth_stats`` of whole sequences, summed up inside of the kernel: one row per sequence, and no row of an empty one."""

    def kernel(batch: Batch) -> dict:
        full = np.flatnonzero(np.diff(batch.offsets))
        at = batch.offsets[full]
        d = matches.depths(batch, *_kernels(batch, engine, 1)).astype(np.int64)
        if not len(full):
            none = np.zeros(0, dtype=np.int64)
            return {"row": none, "h_max": none, "total": none, "n": none, "covered": none}
        return {"row": full, "h_max": np.maximum.reduceat(d, at), "total": np.add.reduceat(d, at), "n": np.diff(batch.offsets)[full], "covered": np.add.reduceat((d > 0).astype(np.int64), at)}

    sums = per_sequence(seqs, kernel, "seq_id long, h_max long, total long, n long, covered long")
    mean = lambda n: F.round(F.col("total") / F.nullif(F.col(n), F.lit(0)), 6)
    return sums.select("seq_id", "h_max", mean("n").alias("h_mean"), (F.col("h_max") - 1).alias("h_less_one_max"), mean("covered").alias("h_mean_covered"))


def forward_at(seqs: DataFrame, queries: DataFrame, engine: str = "array") -> DataFrame:
    """(seq_id, pos, stop, len): the forward window of each asked position, stop and len null where there is none."""
    rows = forward_windows(seqs, engine, keep_missing=True).select("seq_id", F.col("start").alias("pos"), "stop", "len")
    return rows.join(queries.select("seq_id", "pos").distinct(), ["seq_id", "pos"])


SPACE = 32
CONTEXTS = "seq_id long, pos long, word string, start long, stop long, len long, n_words long, snippet string"


def word_contexts(seqs: DataFrame, keywords: list[str], engine: str = "array") -> DataFrame:
    """``CONTEXTS``: the leftmost answer at the first character of each whole-word occurrence, and the words it touches.

    ``seqs`` (seq_id, text), words between single spaces. All of it is made inside of the kernel, so no text is joined to its hits.
    """

    def kernel(batch: Batch) -> dict:
        letter = batch.codes != SPACE
        begins = letter.copy()
        begins[1:] &= ~letter[:-1] | (batch.rows[1:] != batch.rows[:-1])
        starts = np.flatnonzero(begins)
        gap = np.append(np.flatnonzero(~letter), batch.n)
        stops = np.minimum(gap[np.searchsorted(gap, starts)], batch.ends[starts]) if len(starts) else starts
        places, words = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
        for k, keyword in enumerate(keywords):
            codes = code_points(keyword)
            at = starts[stops - starts == len(codes)]
            for j, c in enumerate(codes):
                at = at[batch.codes[at + j] == c]
            places.append(at)
            words.append(np.full(len(at), k))
        p, word = np.concatenate(places), np.concatenate(words)
        first, last = _kernels(batch, engine, 1)
        start, stop, _ = matches.Answers(first, last, p, batch.begins[p], batch.ends[p]).leftmost()
        before = np.append(0, np.cumsum(begins))
        n_words = before[stop + 1] - before[start + 1] + letter[start]
        snippet = ["".join(map(chr, batch.codes[a : b + 1])) for a, b in zip(start.tolist(), stop.tolist(), strict=True)]
        begin = batch.begins[p]
        return {
            "row": batch.rows[p], "pos": p - begin + 1, "word": pa.array(keywords, pa.string()).take(pa.array(word)), "start": start - begin + 1, "stop": stop - begin + 1, "len": stop - start + 1,
            "n_words": n_words, "snippet": pa.array(snippet, pa.string()),
        }

    return per_sequence(seqs, kernel, CONTEXTS)


def covering_kernels(seqs: DataFrame) -> DataFrame:
    """(seq_id, pos, start, stop, len): every kernel with every position it covers."""
    return kernels(seqs).select("seq_id", F.explode(F.sequence("start", "stop")).alias("pos"), "start", "stop", "len")


def _flat(stops: np.ndarray, begin: int) -> scans.Stops:
    return [None, *(None if s == NONE else int(s - begin + 1) for s in stops)]


def sweep_all(seqs: DataFrame, engine: str = "array") -> DataFrame:
    """Leftmost answers of every position by the sequential precomputation with parked kernels: (seq_id, pos, start, stop, len)."""

    def kernel(batch: Batch) -> dict:
        stops = stops_by(engine, batch)
        found = [np.array(scans.Sweep(_flat(stops[a:b], a)).run(), dtype=np.int64).reshape(-1, 2) for a, b in zip(batch.offsets[:-1], batch.offsets[1:], strict=True)]
        pairs = np.concatenate([np.zeros((0, 2), dtype=np.int64), *found])
        return {"row": batch.rows, "pos": np.arange(batch.n) - batch.begins + 1, "start": pairs[:, 0], "stop": pairs[:, 1], "len": pairs[:, 1] - pairs[:, 0] + 1}

    return per_sequence(seqs, kernel, "seq_id long, pos long, start long, stop long, len long")


def sweep_counters(seqs: DataFrame, engine: str = "array") -> DataFrame:
    """(seq_id, kernels, deferrals, longest_cascade, max_depth) of the precomputation."""

    def kernel(batch: Batch) -> dict:
        stops = stops_by(engine, batch)
        first = matches.kernel_starts(batch, stops)
        deep = matches.depths(batch, first, stops[first])
        out = []
        for a, b in zip(batch.offsets[:-1], batch.offsets[1:], strict=True):
            s = scans.Sweep(_flat(stops[a:b], a))
            s.run()
            out.append((int(((first >= a) & (first < b)).sum()), s.deferrals, s.longest_cascade, int(deep[a:b].max(initial=0))))
        cols = np.array(out, dtype=np.int64).reshape(-1, 4)
        return {"row": np.arange(len(out)), "kernels": cols[:, 0], "deferrals": cols[:, 1], "longest_cascade": cols[:, 2], "max_depth": cols[:, 3]}

    return per_sequence(seqs, kernel, "seq_id long, kernels long, deferrals long, longest_cascade long, max_depth long")


def walk_all(seqs: DataFrame, engine: str = "array") -> DataFrame:
    """Leftmost answers of every position by one walk each: (seq_id, pos, start, stop, len, probes)."""

    def kernel(batch: Batch) -> dict:
        stops = stops_by(engine, batch)
        out = []
        for a, b in zip(batch.offsets[:-1], batch.offsets[1:], strict=True):
            forward = _flat(stops[a:b], a)
            out += [scans.walk(forward, p) for p in range(1, len(forward))]
        cols = np.array(out, dtype=np.int64).reshape(-1, 3)
        return {"row": batch.rows, "pos": np.arange(batch.n) - batch.begins + 1, "start": cols[:, 0], "stop": cols[:, 1], "len": cols[:, 1] - cols[:, 0] + 1, "probes": cols[:, 2]}

    return per_sequence(seqs, kernel, "seq_id long, pos long, start long, stop long, len long, probes long")


def walk_query(seqs: DataFrame, queries: DataFrame, engine: str = "array") -> DataFrame:
    """Leftmost answers of the ``queries`` (seq_id, pos) by walks on an index made per sequence: (seq_id, pos, start, stop, len, probes).

    Positions out of range have no row; a repeated query has one.
    """
    column = symbols_column(seqs)
    asked = queries.select("seq_id", "pos").distinct().groupBy("seq_id").agg(F.sort_array(F.collect_list("pos")).alias("asked"))
    joined = seqs.select(F.col("seq_id").cast("long").alias("seq_id"), column).join(asked, "seq_id").select("seq_id", column, "asked")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            for at, batch in slices(rows.column(1)):
                stops = stops_by(engine, batch)
                out = []
                for r, (a, b) in enumerate(zip(batch.offsets[:-1], batch.offsets[1:], strict=True)):
                    forward = _flat(stops[a:b], a)
                    for p in rows.column(2)[at + r].as_py():
                        if 1 <= p <= b - a:
                            start, stop, probes = scans.walk(forward, p)
                            out.append((rows.column(0)[at + r].as_py(), p, start, stop, stop - start + 1, probes))
                yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in range(6)], ["seq_id", "pos", "start", "stop", "len", "probes"])

    return joined.mapInArrow(run, "seq_id long, pos long, start long, stop long, len long, probes long")


def runs(seqs: DataFrame, engine: str = "array", max_occ: int = 1) -> DataFrame:
    """Leftmost answers as runs of positions: (seq_id, from_pos, to_pos, kind, start, stop).

    A kernel serves its run as it is; for kind right the window is [start, pos], for left [pos, stop].
    """

    def kernel(batch: Batch) -> dict:
        start, stop, kind = matches.Answers.of(batch, *_kernels(batch, engine, max_occ)).leftmost()
        anchor = np.where(kind == 2, stop, start)
        new = np.ones(batch.n, dtype=bool)
        new[1:] = (kind[1:] != kind[:-1]) | (anchor[1:] != anchor[:-1])
        new[batch.offsets[:-1][np.diff(batch.offsets) > 0]] = True
        a = np.flatnonzero(new)
        b = np.append(a[1:], batch.n) - 1
        begin = batch.begins[a]
        return {
            "row": batch.rows[a], "from_pos": a - begin + 1, "to_pos": b - begin + 1, "kind": pa.array(model.KINDS).take(pa.array(kind[a])),
            "start": pa.array(start[a] - begin + 1, mask=kind[a] == 2), "stop": pa.array(stop[a] - begin + 1, mask=kind[a] == 1),
        }

    return per_sequence(seqs, kernel, model.RUNS)


def tree_edges(seqs: DataFrame) -> DataFrame:
    """The suffix tree's edges: (seq_id, node_id, parent_id, edge_start, edge_stop, suffix_link, leaf_start)."""

    def kernel(batch: Batch) -> dict:
        out = []
        for r, codes in enumerate(batch.parts()):
            t = suffix_tree.build(codes)
            leaf = {v: i + 1 for i, v in enumerate(t.leaf_of)}
            out += [(r, v, t.parent[v], t.begin[v] + 1, len(t.symbols) if t.stop[v] is None else t.stop[v], t.link[v], leaf.get(v)) for v in range(1, len(t.begin))]
        cols = [pa.array([x[i] for x in out], pa.int64()) for i in range(7)]
        return dict(zip(("row", "node_id", "parent_id", "edge_start", "edge_stop", "suffix_link", "leaf_start"), [np.array(cols[0], dtype=np.int64), *cols[1:]], strict=True))

    return per_sequence(seqs, kernel, "seq_id long, node_id long, parent_id long, edge_start long, edge_stop long, suffix_link long, leaf_start long")


def construction_trace(seqs: DataFrame) -> DataFrame:
    """(seq_id, phase, step, case): new leaves (2) and early ends of phases (3) while the suffix tree was built."""

    def kernel(batch: Batch) -> dict:
        out = [(r, *x) for r, codes in enumerate(batch.parts()) for x in suffix_tree.build(codes, True).trace]
        cols = np.array(out, dtype=np.int64).reshape(-1, 4)
        return {"row": cols[:, 0], "phase": cols[:, 1], "step": cols[:, 2], "case": cols[:, 3]}

    return per_sequence(seqs, kernel, "seq_id long, phase long, step long, case long")


def find_occurrences(seqs: DataFrame, patterns: list[str]) -> DataFrame:
    """(seq_id, pattern, pos): every start of every pattern; a fixed short list of patterns."""
    text = seqs.select("seq_id", "text", F.explode(F.array(*map(F.lit, patterns))).alias("pattern")).filter("pattern <> '' AND contains(text, pattern)")
    starts = F.filter(F.sequence(F.lit(1), F.length("text") - F.length("pattern") + 1), lambda p: F.col("text").substr(p, F.length("pattern")) == F.col("pattern"))
    return text.select("seq_id", "pattern", F.explode(starts).alias("pos")).withColumn("pos", F.col("pos").cast("long"))
