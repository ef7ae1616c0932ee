"""SentencePiece encoding and decoding as best paths through the piece lattice.

A text, with a space mark before it and in place of every space, spans a lattice
whose edges are the vocabulary's pieces; a character that no piece spells alone
is an edge of its UTF-8 byte pieces at a fixed low score. Forward Viterbi gives
every place the best score of a path that reaches it. These scores are exact
heuristics for A-star running backward from the end: the first path it completes
is the best, the second the second best, and so on (:func:`nbest`).

No piece reaches across the start of a run of space marks, so the lattice falls
into segments. Texts are encoded segment-wise: the distinct segments of a chunk
share one vectorised forward pass, which also tells how much a segment's second
path costs (:meth:`Lattice.best`). The ``n`` best paths of a text leave the best
one in no more than the ``n - 1`` segments where that costs least, so A-star runs
in those alone, and their paths are merged (:func:`least_sums`). The paths after the
best are kept as what they change in it: from which place, how many ids go, and
which come instead (:func:`applied` spells them out).

Decoding joins the pieces' bytes, turns space marks into spaces and drops the
first. It gives the text back unless the text holds the space mark itself.

Defined cases: null and empty texts have no ids, score 0 and no second path; a
text with only one path has a null second score; ties go to the path with the
longer last piece; repeated rows are encoded alike; an empty table gives an empty
result; further columns are ignored.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MODEL, MARK = "/opt/tokenizers/piece_bpe_32k.model", "▁"
CHUNK, ROWS, REMEMBERED = 2_000_000, 4096, 400_000
#: Best paths of each text, and ids in a batch that goes back to Spark.
PATHS, FLAT = 8, 2_000_000
_SEED, _MULTIPLY = np.uint64(0x2545F4914F6CDD1D), np.uint64(0x9E3779B97F4A7C15)


def read_model(path: str = MODEL) -> dict:
    """Pieces, scores and byte ids of a SentencePiece model file."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    ids = range(model.get_piece_size())
    usual = [i for i in ids if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i))]
    return {
        "pieces": {model.id_to_piece(i): (i, model.get_score(i)) for i in usual},
        "bytes": {int(model.id_to_piece(i)[3:5], 16): i for i in ids if model.is_byte(i)},
        "unknown": model.unk_id(),
        "size": model.get_piece_size(),
    }


class Lattice:
    """The pieces of a model in a hash table, and best paths over many segments at once."""

    SLOTS = 18

    def __init__(self, model: dict) -> None:
        self.bytes, self.unknown = model["bytes"], model["unknown"]
        usable = [s for _, s in model["pieces"].values() if s > -1e8]
        self.floor = min(usable, default=0.0) - 10.0
        # models mark runs of space marks with a score far below all others; they count as the floor
        self.pieces = {p: (i, max(s, self.floor)) for p, (i, s) in model["pieces"].items()}
        self.longest = max(map(len, self.pieces), default=1)
        names = list(self.pieces)
        keys = np.array([self._key(p) for p in names], np.uint64)
        self.keys, self.at = (np.zeros(1 << self.SLOTS, t) for t in (np.uint64, np.int32))
        self.spare: dict[int, int] = {}
        self.crowded = np.zeros(1 << self.SLOTS, bool)
        slots = (keys * _MULTIPLY) >> np.uint64(64 - self.SLOTS)
        for i, (slot, key) in enumerate(zip(slots.tolist(), keys.tolist())):
            if self.keys[slot]:
                self.spare[key], self.crowded[slot] = i, True
            else:
                self.keys[slot], self.at[slot] = key, i
        spare = sorted(self.spare)
        self.spare_keys = np.array(spare, np.uint64)
        self.spare_at = np.array([self.spare[k] for k in spare], np.int32)
        scores = [self.pieces[p][1] for p in names]
        self.worth, self.single_worth = np.array([*scores, -np.inf]), np.array([*scores, self.floor])
        self.ids = np.array([self.pieces[p][0] for p in names], np.int32)
        spelled = [b""] * model["size"]
        for p, (i, _) in self.pieces.items():
            spelled[i] = p.replace(MARK, " ").encode()
        for b, i in self.bytes.items():
            spelled[i] = bytes([b])
        self.spelled_from = np.concatenate(([0], np.cumsum([len(s) for s in spelled])))
        self.spelled = np.frombuffer(b"".join(spelled), np.uint8)

    @staticmethod
    def _key(piece: str) -> int:
        h = int(_SEED)
        for c in piece:
            h = ((h + ord(c) + 1) * 0xD6E8FEB86659FD93) & (2**64 - 1)
        return h or 1

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Number of the piece with each key, or -1."""
        slots = (keys * _MULTIPLY) >> np.uint64(64 - self.SLOTS)
        out = np.where(self.keys[slots] == keys, self.at[slots], -1)
        again = np.flatnonzero(self.crowded[slots] & (out < 0))
        if len(again):
            own = keys.reshape(-1)[again] if keys.ndim == 1 else keys[np.unravel_index(again, keys.shape)]
            place = np.minimum(np.searchsorted(self.spare_keys, own), len(self.spare_keys) - 1)
            out[again] = np.where(self.spare_keys[place] == own, self.spare_at[place], -1)
        return out

    def single(self, char: str) -> list[int]:
        found = [self.bytes.get(b, self.unknown) for b in char.encode("utf-8", "surrogatepass")]
        return found

    def best(self, segments: list[str]) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
        """Of each segment: ids of the best path, its score, and how much less the second best scores (inf: there is none)."""
        lengths = np.array([len(s) for s in segments])
        ids: list = [None] * len(segments)
        score, gap = np.zeros(len(segments)), np.full(len(segments), np.inf)
        order = np.argsort(lengths, kind="stable")
        a = 0
        while a < len(order):
            top = max(8, 1 << int(lengths[order[a]] - 1).bit_length()) if lengths[order[a]] else 8
            b = int(np.searchsorted(lengths[order], top, "right"))
            b = min(b, a + max(1, ROWS * 8 // top))
            self._some([segments[i] for i in order[a:b]], order[a:b], ids, score, gap)
            a = b
        return ids, score, gap

    def _some(self, segments: list[str], where: np.ndarray, ids: list, score: np.ndarray, gap: np.ndarray) -> None:
        n, sizes = len(segments), np.array([len(s) for s in segments])
        width = int(sizes.max())
        points = np.frombuffer("".join(segments).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        chars = np.zeros((n, width), np.uint64)
        chars[np.arange(width) < sizes[:, None]] = points
        chars = np.ascontiguousarray(chars.T)  # a row for each place, so that the steps below run along rows
        reach = min(self.longest, width)
        high, second = np.full((width + 1, n), -np.inf), np.full((width + 1, n), -np.inf)
        high[0] = 0
        step = np.zeros((width + 1, n), np.int16)
        # pieces[l - 1, s]: the piece that spells l characters from s
        pieces, key = np.full((reach, width, n), -1, np.int32), np.full((width, n), _SEED)
        for length in range(1, reach + 1):
            key = (key[: width - length + 1] + chars[length - 1 :] + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
            pieces[length - 1, : len(key)] = self.find(key.reshape(-1)).reshape(key.shape)
        for end in range(1, width + 1):
            now, then, by = high[end], second[end], step[end]
            for length in range(min(reach, end), 0, -1):
                # one number past the last piece stands for no piece, and scores accordingly
                total = (self.single_worth if length == 1 else self.worth)[pieces[length - 1, end - length]]
                total += high[end - length]
                better = total > now
                if better.any():
                    np.maximum(then, np.minimum(now, total), out=then)
                    np.copyto(now, total, where=better)
                    np.copyto(by, length, where=better)
                else:
                    np.maximum(then, total, out=then)
        rows, at = np.arange(n), sizes.copy()
        score[where] = high[sizes, rows]
        least, back = np.full(n, np.inf), []
        live = rows[at > 0]
        while len(live):
            place = at[live]
            length = step[place, live].astype(np.int64)
            least[live] = np.minimum(least[live], high[place, live] - second[place, live])
            back.append((live, pieces[length - 1, place - length, live], place))
            at[live] = place - length
            live = live[at[live] > 0]
        gap[where] = least
        row = np.concatenate([x[0] for x in back]) if back else np.empty(0, np.int64)
        piece = np.concatenate([x[1] for x in back]) if back else np.empty(0, np.int32)
        place = np.concatenate([x[2] for x in back]) if back else np.empty(0, np.int64)
        order = np.lexsort((place, row))
        row, piece, place = row[order], piece[order], place[order]
        found = np.where(piece >= 0, self.ids[piece], -1)
        cuts = np.searchsorted(row, np.arange(n + 1))
        odd = set(row[piece < 0].tolist())
        for i, to in enumerate(where.tolist()):
            own = found[cuts[i] : cuts[i + 1]]
            if i in odd:
                ends = place[cuts[i] : cuts[i + 1]]
                own = np.array([y for x, e in zip(own.tolist(), ends.tolist()) for y in ([x] if x >= 0 else self.single(segments[i][e - 1]))], np.int32)
            ids[to] = own

    def decode(self, ids: np.ndarray) -> bytes:
        """The text of a path as UTF-8, without the leading space."""
        size = self.spelled_from[ids + 1] - self.spelled_from[ids]
        begin = np.cumsum(size) - size
        places = np.repeat(self.spelled_from[ids] - begin, size) + np.arange(int(size.sum()))
        return self.spelled[places].tobytes()[1:]


def marked(text: str) -> str:
    return MARK + text.replace(" ", MARK) if text else ""


def segments_of(text: str) -> list[str]:
    """Pieces of the marked text that no vocabulary piece reaches across."""
    if not text:
        return []
    if "  " in text or text[0] == " " or text[-1] == " " or MARK in text:
        return re.findall(f"{MARK}+[^{MARK}]*", marked(text))
    return [MARK + w for w in text.split(" ")]


def nbest(lattice: Lattice, text: str, n: int) -> list[tuple[float, list[int]]]:
    """The ``n`` best paths of a text, best first."""
    s = marked(text)
    return a_star(lattice, s, n) if s else [(0.0, [])]


def a_star(lattice: Lattice, s: str, n: int) -> list[tuple[float, list[int]]]:
    """The ``n`` best paths of a marked text: forward Viterbi, then A-star from the end.

    Of equal scores the path nearest to the start goes on, so ties are completed one
    by one, the one with the longer last piece first.
    """
    size = len(s)

    def edges(end: int) -> Iterator[tuple[int, float, list[int]]]:
        for start in range(max(0, end - lattice.longest), end):
            piece = lattice.pieces.get(s[start:end])
            if piece is not None:
                yield start, piece[1], [piece[0]]
            elif end - start == 1:
                yield start, lattice.floor, lattice.single(s[start])

    into = [list(edges(end)) for end in range(size + 1)]
    high = [0.0] + [float("-inf")] * size
    for end in range(1, size + 1):
        high[end] = max(high[a] + w for a, w, _ in into[end])
    queue, tick, found = [(-high[size], size, 0, 0.0, None)], 0, []
    while queue and len(found) < n:
        _, at, _, tail, path = heapq.heappop(queue)
        if at == 0:
            ids = []
            while path is not None:
                ids += path[0]
                path = path[1]
            found.append((tail, ids))
            continue
        for start, worth, ids in into[at]:
            tick += 1
            heapq.heappush(queue, (-round(tail + worth + high[start], 9), start, tick, tail + worth, (ids, path)))
    return found


def least_sums(lists: list[list[float]], n: int) -> list[tuple[float, tuple[int, ...]]]:
    """The ``n`` least sums of one number from each ascending list, with the places taken."""
    first = (0,) * len(lists)
    queue, met, found = [(sum(x[0] for x in lists), first)], {first}, []
    while queue and len(found) < n:
        total, at = heapq.heappop(queue)
        found.append((total, at))
        for i, own in enumerate(lists):
            further = (*at[:i], at[i] + 1, *at[i + 1 :])
            if further[i] < len(own) and further not in met:
                met.add(further)
                heapq.heappush(queue, (total + own[further[i]] - own[at[i]], further))
    return found


class Encoder:
    """A lattice with the segments it has met; at most ``REMEMBERED`` of them, then it starts anew."""

    def __init__(self, model: dict) -> None:
        self.lattice = Lattice(model)
        self.forget()

    def forget(self) -> None:
        self.known: dict[str, int] = {}
        self.ids: list[np.ndarray] = []
        self.score = self.gap = np.empty(0)
        self.others: dict[tuple[str, int], list[tuple[float, np.ndarray]]] = {}

    def rows(self, segments: list[str]) -> np.ndarray:
        """Where each of the distinct ``segments`` is kept."""
        if len(self.known) > REMEMBERED:
            self.forget()
        fresh = [s for s in segments if s not in self.known]
        if fresh:
            ids, score, gap = self.lattice.best(fresh)
            self.known.update(zip(fresh, range(len(self.ids), len(self.ids) + len(fresh))))
            self.ids += ids
            self.score, self.gap = np.concatenate((self.score, score)), np.concatenate((self.gap, gap))
        return np.array([self.known[s] for s in segments], np.int64)

    def __call__(self, texts: list[str | None]) -> Iterator[tuple[np.ndarray, float, float | None]]:
        """ids, best score and second-best score of each text."""
        for ids, found in self.paths(texts, 2):
            yield ids, found[0][0], found[1][0] if len(found) > 1 else None

    def paths(self, texts: list[str | None], n: int) -> Iterator[tuple[np.ndarray, list[tuple[float, list[tuple[int, int, np.ndarray]]]]]]:
        """Ids of each text's best path, and of its ``n`` best paths, best first, the score and what they change in the best."""
        a = held = 0
        for b, text in enumerate(texts):
            held += len(text or "")
            if held >= CHUNK or b == len(texts) - 1:
                yield from self.chunk(texts[a : b + 1], n)
                a, held = b + 1, 0

    def ways(self, segment: str, best: np.ndarray, n: int) -> list[tuple[float, np.ndarray]]:
        """What each of the ``n`` best paths of a segment scores less than the best, and its ids."""
        key = segment, n
        if key not in self.others:
            found = a_star(self.lattice, segment, n)
            top, own = found[0][0], best.tolist()
            self.others[key] = [(0.0, best), *((top - s, np.array(ids, np.int32)) for s, ids in found if ids != own)][:n]
        return self.others[key]

    def chunk(self, texts: list[str | None], n: int) -> Iterator[tuple]:
        cut = [segments_of(t or "") for t in texts]
        codes, distinct = pd.factorize(np.array([s for own in cut for s in own], object))
        kept = self.rows(list(distinct))
        ids, score, gap = [self.ids[i] for i in kept.tolist()], self.score[kept], self.gap[kept]
        sizes = np.array([len(x) for x in ids], np.int64)
        begin = np.concatenate(([0], np.cumsum(sizes)))
        flat = np.concatenate(ids) if len(ids) else np.empty(0, np.int32)
        at = 0
        for own in cut:
            mine = codes[at : at + len(own)]
            at += len(own)
            if not len(mine):
                yield np.empty(0, np.int32), [(0.0, [])]
                continue
            many = sizes[mine]
            ends = np.cumsum(many)
            places = np.repeat(begin[mine] - (ends - many), many) + np.arange(int(many.sum()))
            best, total, less = flat[places], float(score[mine].sum()), gap[mine]
            left = np.argpartition(less, n - 2)[: n - 1] if 1 < n <= len(less) else np.arange(len(less) if n > 1 else 0)
            left = np.sort(left[np.isfinite(less[left])])
            ways = [self.ways(own[i], ids[mine[i]], n) for i in left.tolist()]
            begins = (ends[left] - many[left]).tolist()
            found = [
                (total - cost, [(at, len(w[0][1]), w[x][1]) for at, w, x in zip(begins, ways, taken) if x])
                for cost, taken in least_sums([[x for x, _ in w] for w in ways], n)
            ]
            yield best, found


def applied(ids, changes) -> list[int]:
    """The ids of a path from those of the best one and its changes (place, ids that go, ids that come)."""
    out, a = [], 0
    for at, drop, fresh in changes:
        out += [*ids[a:at], *fresh]
        a = at + drop
    return [int(i) for i in (*out, *ids[a:])]


CHANGES = "array<array<struct<at:int,drop:int,ids:array<int>>>>"


def lists(values: pa.Array, sizes: list[int]) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)), values)


def flat(arrays: list[np.ndarray]) -> pa.ListArray:
    return lists(pa.array(np.concatenate(arrays).astype(np.int32) if arrays else np.empty(0, np.int32)), [len(x) for x in arrays])


def encode(docs: DataFrame, path: str = MODEL, n: int = PATHS) -> DataFrame:
    """doc_id, ids, score, second_score, decodes, scores, changes for every row of ``docs(doc_id, text)``.

    ``scores`` and ``changes`` are those of the ``n`` best paths, best first: the
    first changes nothing in ``ids``, the others name the places where they leave
    it (:func:`nbest_paths` gives their ids). ``decodes``: decoding the ids gives
    the text.
    """
    kind = dict(docs.dtypes)["doc_id"]
    schema = f"doc_id {kind}, ids array<int>, score double, second_score double, decodes boolean, scores array<double>, changes {CHANGES}"
    shared = docs.sparkSession.sparkContext.broadcast(read_model(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(shared.value)
        for batch in batches:
            for a in range(0, len(batch), 1000):
                part = batch.slice(a, 1000)
                texts = part.column(1).to_pylist()
                rows, same, held, first = [], [], 0, 0
                for i, found in enumerate(encoder.paths(texts, n)):
                    rows.append(found)
                    same.append(encoder.lattice.decode(found[0]) == (texts[i] or "").encode())
                    held += len(found[0])
                    if held > FLAT or i == len(texts) - 1:
                        yield batch_of(part.column(0).slice(first, len(rows)), rows, same)
                        rows, same, held, first = [], [], 0, i + 1

    def batch_of(keys: pa.Array, rows: list[tuple], same: list[bool]) -> pa.RecordBatch:
        ways = [way for _, found in rows for way in found]
        moves = [move for _, own in ways for move in own]
        sizes = [len(found) for _, found in rows]
        told = pa.StructArray.from_arrays([pa.array([m[0] for m in moves], pa.int32()), pa.array([m[1] for m in moves], pa.int32()), flat([m[2] for m in moves])], ["at", "drop", "ids"])
        columns = [
            keys, flat([ids for ids, _ in rows]), pa.array([found[0][0] for _, found in rows], pa.float64()), pa.array([found[1][0] if len(found) > 1 else None for _, found in rows], pa.float64()),
            pa.array(same, pa.bool_()), lists(pa.array([s for s, _ in ways], pa.float64()), sizes), lists(lists(told, [len(own) for _, own in ways]), sizes),
        ]
        return pa.RecordBatch.from_arrays(columns, ["doc_id", "ids", "score", "second_score", "decodes", "scores", "changes"])

    return docs.select("doc_id", "text").mapInArrow(run, schema)


def nbest_paths(encoded: DataFrame) -> DataFrame:
    """doc_id, rank, score, ids: every path of :func:`encode`'s rows, spelled out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int32(), pa.float64(), pa.list_(pa.int32()))
        for batch in batches:
            for i in range(len(batch)):
                ids, scores, changes = (batch.column(c)[i].as_py() for c in (1, 2, 3))
                rows = [(r + 1, s, applied(ids, [(m["at"], m["drop"], m["ids"]) for m in own])) for r, (s, own) in enumerate(zip(scores, changes))]
                key = batch.column(0).take(pa.array([i] * len(rows), pa.int32()))
                yield pa.RecordBatch.from_arrays([key, *(pa.array([r[j] for r in rows], t) for j, t in enumerate(kinds))], ["doc_id", "rank", "score", "ids"])

    return encoded.select("doc_id", "ids", "scores", "changes").mapInArrow(run, f"doc_id {dict(encoded.dtypes)['doc_id']}, rank int, score double, ids array<int>")


def decode(encoded: DataFrame, path: str = MODEL) -> DataFrame:
    """doc_id, text from ``encoded(doc_id, ids)``; bytes that are no UTF-8 become replacement characters."""
    shared = encoded.sparkSession.sparkContext.broadcast(read_model(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattice = Lattice(shared.value)
        for batch in batches:
            texts = [lattice.decode(np.array(x or [], np.int64)).decode("utf-8", "replace") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, f"doc_id {dict(encoded.dtypes)['doc_id']}, text string")


def digest(encoded: DataFrame) -> DataFrame:
    """doc_id, n_ids, score, second_score, decodes, ids_hash, scores, path_hashes of :func:`encode`'s rows; a path's hash is that of the best ids and of its changes."""
    return encoded.withColumn("ids_hash", F.xxhash64("ids")).select(
        "doc_id", F.size("ids").cast("long").alias("n_ids"), "score", "second_score", "decodes", "ids_hash",
        "scores", F.transform("changes", lambda c: F.xxhash64("ids_hash", c)).alias("path_hashes"),
    )
