"""Both passes over a store whose chunks are inline (``sources.store``), a step of whole files at a time.

A reference to such a chunk, and the key of its records, are longer than the chunk:
joining recipes with records would write many times the data.  Here the chunks of a
step are deduplicated, each distinct one is scanned once, and its records are
attributed to the step's references in order.  A chunk is scanned once per step it
occurs in, not once per store; nothing is shuffled or written.

What a reference gives is what ``attribution`` says: exact hits, a seam or an edge
with the chunk before, and spans, by the same cells and the same walk.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions.automaton import Automaton, Matcher, matcher
from ..functions.batches import STEP_BYTES, by_bytes
from ..functions.dictionary import Dictionary
from ..functions.seams import Cells
from .attribution import COLUMNS, FILE, SpanWalk, chains
from .scan import inside

FOUND = "backup_id long, file_id long, kw_id int, offset long, via string"
#: ``(backup_id, file_id, data, ends, first, own, last)``: chunks ``first`` to ``last`` of a file; matches that are complete before ``own`` belong to the step before.
Part = tuple[int, int, bytes, np.ndarray, int, int, int]


def steps(batches: Iterator[pa.RecordBatch], cut, longest: int, most: int = STEP_BYTES) -> Iterator[list[Part]]:
    """Whole files up to ``most`` bytes together; a longer one in parts, which see the chunks before that a keyword may begin in."""
    for b in by_bytes(batches, 2, most):
        whole: list[Part] = []
        for backup, file, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
            raw = data.as_py()
            if not raw:
                continue
            ends = cut.ends(raw)
            if len(raw) <= most:
                whole.append((backup, file, raw, ends, 0, 0, len(ends)))
                continue
            s = 0
            while s < len(ends):
                begin = int(ends[s - 1]) if s else 0
                e = max(s + 1, int(np.searchsorted(ends, begin + most, side="right")))
                yield [(backup, file, raw, ends, int(np.searchsorted(ends, begin - longest + 1, side="right")), s, e)]
                s = e
        if whole:
            yield whole


def _longest(automaton: Automaton, strings: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(string, keyword, length) of the longest partials, a state at a time."""
    states = automaton.last_states(strings)
    order = np.argsort(states, kind="stable")
    who, what, size = [], [], []
    for part in np.split(order, np.flatnonzero(np.diff(states[order])) + 1) if len(order) else ():
        for k, n in automaton.partials(int(states[part[0]])):
            who.append(part), what.append(np.full(len(part), k)), size.append(np.full(len(part), n))
    none = np.zeros(0, np.int64)
    return tuple(np.concatenate([none, *x]) for x in (who, what, size))


def _partials(m: Matcher, strings: list[bytes]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The longest prefixes at the ends and the longest suffixes at the starts."""
    reach = m.dictionary.longest - 1
    if not reach:
        return [(np.zeros(0, np.int64),) * 3] * 2
    if not m.large:
        return [_longest(m.forward, [s[-reach:] for s in strings]), _longest(m.backward, [s[:reach][::-1] for s in strings])]
    rows = [[(i, k, n) for i, own in enumerate(side) for k, n in own] for side in m.edges(strings)]
    return [tuple(np.array(c, np.int64) for c in (zip(*r) if r else ((), (), ()))) for r in rows]


def _runs(counts: np.ndarray) -> np.ndarray:
    """0 to n - 1 for each n."""
    return np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)


def found_in(step: list[Part], m: Matcher, kept: Cells, *, tiny: int, spanning: bool, mode: str) -> tuple[np.ndarray, ...]:
    """(part, keyword, offset, via) of a step's matches; via: 0 exact, 1 seam, 2 edge, 3 span."""
    words = m.dictionary.keywords
    sizes = np.array([len(k) for k in words], np.int64)
    # the references in order, and their distinct chunks
    starts = [np.concatenate(([0], ends[:-1]))[first:last] for _, _, _, ends, first, _, last in step]
    stops = [ends[first:last] for _, _, _, ends, first, _, last in step]
    part = np.repeat(np.arange(len(step)), [len(x) for x in starts])
    own = np.concatenate([np.arange(first, last) >= mine for _, _, _, _, first, mine, last in step])
    seen: dict[bytes, int] = {}
    chunk = np.array([seen.setdefault(raw[i:j], len(seen)) for (_, _, raw, *_), a, z in zip(step, starts, stops) for i, j in zip(a.tolist(), z.tolist())], np.int64)
    start, stop, strings = np.concatenate(starts), np.concatenate(stops), list(seen)

    # first pass: records by (chunk, keyword), in the order of chunks
    who, what, where = m.exact(strings) if m.large else m.forward.occurrences(strings)
    hit = who * len(words) + what
    order = np.lexsort((where, hit))
    hit, where = hit[order], where[order]
    ahead, back = _partials(m, strings) if mode != "in_chunk" else [(np.zeros(0, np.int64),) * 3] * 2
    at: dict[int, list[int]] = {i * len(words) + k: a for i, k, a in inside(strings, m.dictionary)} if spanning and mode != "in_chunk" else {}
    key = np.unique(np.concatenate([hit, *(x[0] * len(words) + x[1] for x in (ahead, back)), np.array(list(at), np.int64)]))
    lpre, lsuf = np.zeros(len(key), np.int64), np.zeros(len(key), np.int64)
    for side, x in ((lpre, ahead), (lsuf, back)):
        side[np.searchsorted(key, x[0] * len(words) + x[1])] = x[2]
    n_exact = np.searchsorted(hit, key, side="right") - np.searchsorted(hit, key)
    edge = (n_exact == 0) & (lpre <= tiny) & (lsuf <= tiny) & (sizes[key % len(words)] > 2 * tiny)
    whole = np.isin(key, np.array(list(at), np.int64))

    # second pass: a row for each reference and record of its chunk
    of = key // len(words)
    begin = np.searchsorted(of, np.arange(len(strings)))
    count = np.searchsorted(of, np.arange(len(strings)), side="right") - begin
    times = count[chunk]
    ref = np.repeat(np.arange(len(chunk)), times)
    rec = np.repeat(begin[chunk], times) + _runs(times)
    kw = key[rec] % len(words)
    out = []

    def add(rows: np.ndarray, offset: np.ndarray, via: np.ndarray | int) -> None:
        good = own[ref[rows]]
        out.append((part[ref[rows]][good], kw[rows][good], offset[good], np.broadcast_to(via, len(rows))[good]))

    again = n_exact[rec]
    rows = np.repeat(np.arange(len(rec)), again)
    add(rows, start[ref[rows]] + where[np.repeat(np.searchsorted(hit, key[rec]), again) + _runs(again)], 0)
    if mode != "in_chunk":
        order = np.lexsort((ref, kw))
        a, b = order[:-1], order[1:]
        meet = (kw[a] == kw[b]) & (ref[b] == ref[a] + 1) & (part[ref[a]] == part[ref[b]])
        meet &= (lpre[rec[a]] > 0) & (lsuf[rec[b]] > 0) & (lpre[rec[a]] + lsuf[rec[b]] >= sizes[kw[b]])
        a, b = a[meet], b[meet]
        cells: dict[tuple[int, int, int], list[int]] = {}
        pairs = list(zip(kw[b].tolist(), lpre[rec[a]].tolist(), lsuf[rec[b]].tolist()))
        for cell in set(pairs):
            cells[cell] = kept.get(*cell)
        again = np.array([len(cells[c]) for c in pairs], np.int64)
        offs = np.array([o for c in pairs for o in cells[c]], np.int64)
        a, b = np.repeat(a, again), np.repeat(b, again)
        add(b, start[ref[b]] - lpre[rec[a]] + offs, np.where(edge[rec[a]] | edge[rec[b]], 2, 1))
    if at:
        group = kw * len(step) + part[ref]
        some = order[np.isin(group[order], np.unique(group[whole[rec]]))]
        walk, rows, offs = SpanWalk(chains(kept)), [], []
        for row, r, c in zip(some.tolist(), ref[some].tolist(), rec[some].tolist()):
            ended = walk.step((int(group[row]),), int(kw[row]), r, int(start[r]), int(stop[r] - start[r]), int(lpre[c]), int(lsuf[c]), at.get(int(key[c]), ()))
            rows += [row] * len(ended)
            offs += ended
        add(np.array(rows, np.int64), np.array(offs, np.int64), 3)
    return tuple(np.concatenate(c) for c in zip(*out))


def search(files: DataFrame, cut, dictionary: Dictionary, *, engine: str = "auto", tiny: int = 1, spanning: bool = False, mode: str = "matches") -> DataFrame:
    """``(backup_id, file_id, kw_id, offset, via)`` over inline ``files``; in mode ``files`` ``(backup_id, file_id, kw_id)``, repeated."""
    names = np.array(["exact", "seam", "edge", "span"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, kept = matcher(dictionary, engine == "lockstep"), Cells(dictionary.keywords)
        for step in steps(batches, cut, dictionary.longest):
            part, kw, offset, via = found_in(step, m, kept, tiny=tiny, spanning=spanning, mode=mode)
            if mode == "files":
                part, kw = np.divmod(np.unique(part * len(dictionary) + kw), len(dictionary))
            backup, file = (np.array([x[i] for x in step], np.int64)[part] for i in (0, 1))
            cols = [pa.array(backup), pa.array(file), pa.array(kw.astype(np.int32))]
            if mode != "files":
                cols += [pa.array(offset), pa.array(names[via].tolist(), pa.string())]
            yield pa.RecordBatch.from_arrays(cols, COLUMNS[: len(cols)])

    return files.select(*FILE, "data").mapInArrow(run, ", ".join(FOUND.split(", ")[:3]) if mode == "files" else FOUND)
