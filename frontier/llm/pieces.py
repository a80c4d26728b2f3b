"""SentencePiece encoding and decoding by a max-plus parallel scan.

A segmentation is a path through the lattice of vocabulary pieces. For a model with piece
weights (unigram) a step adds the weight of its piece. For a merge model (BPE) a step is
worth 0 if its piece and the one before it stay two when both are encoded together, and
minus infinity otherwise: the encoding of a text is the one path that is worth 0 (merges
inside two neighbouring pieces run as they would in the pair alone, so pairwise stability
decides). Best values over all paths are a max-plus product along the text, which is
associative, so it can be taken in parallel:

* texts fall into units that no piece crosses; each distinct unit of a slice is segmented
  once, all units of a length together;
* giant texts are cut into chunks dealt over the cluster. A chunk yields its transfer
  matrix from the states at its left border (pieces that end at or cross it) to those at
  its right border; matrices are combined over a tree, a bounded number at a time, states
  are chosen on the way down, and each chunk is traced back by itself between its two states.

The tokenizer file is read once on the driver (a parameter); executors get its tables.
"""

from __future__ import annotations

import hashlib
import sys
import types

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import materialize, ship, small_batches
from frontier.llm.textkit import mix, slices

ship(__name__)

SPACE = "▁"
LOST = float("-inf")
UNIT = 48  # longest unit segmented in bulk
TEXT_SLICE = 1_000_000  # bytes


def merge_encode(text: str, rank: dict[str, float]) -> list[str]:
    """Plain merging: the best-ranked neighbouring pair first, the leftmost of equals."""
    parts = list(text)
    while len(parts) > 1:
        best, at = LOST, -1
        for i in range(len(parts) - 1):
            r = rank.get(parts[i] + parts[i + 1], LOST)
            if r > best:
                best, at = r, i
        if at < 0:
            break
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
    return parts


def load_model(path: str) -> dict:
    """Tables of a SentencePiece model file: pieces, scores, kinds. Pieces that merging never makes are left out."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    size = sp.get_piece_size()
    names = [sp.id_to_piece(i) for i in range(size)]
    plain = [i for i in range(size) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
    score = {names[i]: sp.get_score(i) for i in plain}
    ids = {names[i]: i for i in plain}
    # merge models score the k-th merge -k, so their scores are whole numbers
    kind = "merge" if all(float(s).is_integer() for s in score.values()) else "unigram"
    if kind == "merge":
        ids = {p: i for p, i in ids.items() if merge_encode(p, score) == [p]}
    raw = [b""] * size
    for i in range(size):
        if sp.is_byte(i):
            raw[i] = bytes([int(names[i][3:5], 16)])
        elif i in plain:
            raw[i] = names[i].replace(SPACE, " ").encode()
        elif sp.is_unknown(i):
            raw[i] = " ⁇ ".encode()
    byte_ids = [-1] * 256
    for i in range(size):
        if sp.is_byte(i):
            byte_ids[int(names[i][3:5], 16)] = i
    inner = any(a != SPACE and b == SPACE for p in ids for a, b in zip(p, p[1:]))
    return {"digest": hashlib.sha256(repr(sorted(score.items())).encode()).hexdigest(), "ids": ids, "score": score, "kind": kind, "raw": raw, "bytes": byte_ids, "unk": sp.unk_id(), "longest": max(map(len, ids)), "splits": not inner, "chars": sorted({ord(c) for p in ids for c in p})}


class Slots:
    """A bounded hash table from 64-bit keys to numbers, looked up and filled by whole arrays."""

    def __init__(self, bits: int):
        self.mask = np.uint64((1 << bits) - 1)
        self.limit = 1 << (bits - 1)
        self.clear()

    def clear(self) -> None:
        self.keys = np.zeros(int(self.mask) + 1, np.uint64)
        self.values = np.full(int(self.mask) + 1, -1, np.int32)
        self.used = 0

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The number of each key, -1 where it is not known."""
        slot = mix(keys) & self.mask
        out = np.full(len(keys), -1, np.int32)
        live = np.arange(len(keys))
        while len(live):
            at = slot[live]
            number, same = self.values[at], self.keys[at] == keys[live]
            out[live[same]] = number[same]
            live = live[~same & (number >= 0)]
            slot[live] = (slot[live] + np.uint64(1)) & self.mask
        return out

    def add(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Store distinct keys that are not known yet."""
        slot = mix(keys) & self.mask
        live = np.arange(len(keys))
        while len(live):
            free = live[self.values[slot[live]] < 0]
            _, first = np.unique(slot[free], return_index=True)
            put = free[first]
            self.keys[slot[put]], self.values[slot[put]] = keys[put], values[put]
            live = live[~np.isin(live, put)]
            slot[live] = (slot[live] + np.uint64(1)) & self.mask
        self.used += len(keys)


class Lattice:
    """Segmentation with one vocabulary. Characters outside it are steps of their own (id -1 - code point)."""

    def __init__(self, model: dict):
        self.model, self.ids, self.score = model, model["ids"], model["score"]
        self.kind, self.longest = model["kind"], model["longest"]
        self.text_of = {i: p for p, i in self.ids.items()}
        worst = min(self.score.values(), default=0.0)
        self.other = worst - 10.0
        self.known = np.array(model["chars"], np.uint32)
        self.stable: dict[tuple[int, int], bool] = {}
        codes = [np.fromiter(map(ord, p), np.uint32, len(p)) for p in self.ids]
        keys = np.array([int(self._roll(c)) for c in codes], np.uint64)
        order = np.argsort(keys)
        self.keys, self.numbers = keys[order], np.array(list(self.ids.values()), np.int64)[order]
        self.bits = np.zeros(1 << 22, bool)
        self.bits[self.keys & np.uint64((1 << 22) - 1)] = True
        self.weight = np.full(max(self.ids.values(), default=0) + 1, LOST)
        for p, i in self.ids.items():
            self.weight[i] = 0.0 if self.kind == "merge" else self.score[p]
        self.pairs = Slots(21)
        self.seen = Slots(21)
        self._forget()

    def _forget(self) -> None:
        self.seen.clear()
        self.seen_at = np.zeros(1 << 16, np.int64)
        self.seen_ids = np.zeros(1 << 18, np.int32)

    def _roll(self, codes):
        h = np.zeros(1, np.uint64)
        for c in mix(codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(1)):
            h = h * np.uint64(0x9FB21C651E98DF25) + c
        return mix(h + np.uint64(len(codes)))[0]

    # --- one text, any entry state -------------------------------------------------------

    def token(self, piece: str) -> int | None:
        found = self.ids.get(piece)
        return -1 - ord(piece) if found is None and len(piece) == 1 else found

    def step(self, before: int | None, token: int) -> float:
        if self.kind != "merge":
            return float(self.weight[token]) if token >= 0 else self.other
        if before is None:
            return 0.0
        if before < 0 or token < 0:
            return 0.0 if before < 0 and chr(-1 - before) not in self.ids or token < 0 and chr(-1 - token) not in self.ids else LOST
        got = self.stable.get((before, token))
        if got is None:
            if len(self.stable) > 300_000:
                self.stable.clear()
            a, b = self.text_of[before], self.text_of[token]
            got = self.stable[before, token] = merge_encode(a + b, self.score) == [a, b]
        return 0.0 if got else LOST

    def paths(self, text: str, start: int, first: int | None, stop: int):
        """Best value, last piece and its start for every position reachable from (start, first) by pieces that begin before `stop`."""
        value, last, back = {start: 0.0}, {start: first}, {start: -1}
        for p in range(start, stop):
            if p not in value:
                continue
            for q in range(p + 1, min(p + self.longest, len(text)) + 1):
                t = self.token(text[p:q])
                if t is None:
                    continue
                v = value[p] + self.step(last[p], t)
                if v > value.get(q, LOST):
                    value[q], last[q], back[q] = v, t, p
        return value, last, back

    def trace(self, last, back, end: int) -> list[int]:
        out = []
        while back[end] >= 0:
            out.append(last[end])
            end = back[end]
        return out[::-1]

    def segment(self, text: str) -> list[int]:
        _, last, back = self.paths(text, 0, None, len(text))
        return self.trace(last, back, len(text))

    def spell(self, tokens: list[int]) -> list[int]:
        """Piece ids, with bytes (or the unknown id) for characters outside the vocabulary."""
        out = []
        for t in tokens:
            if t >= 0:
                out.append(t)
            else:
                own = [self.model["bytes"][b] for b in chr(-1 - t).encode("utf-8", "surrogatepass")]
                out.extend(own if min(own) >= 0 else [self.model["unk"]])
        return out

    # --- many short units at once --------------------------------------------------------

    def pairs_stable(self, before: np.ndarray, token: np.ndarray) -> np.ndarray:
        key = ((before.astype(np.uint64) << np.uint64(32)) | token.astype(np.uint64)) + np.uint64(1)
        got = self.pairs.find(key)
        fresh = np.unique(key[got < 0])
        if len(fresh):
            if self.pairs.used + len(fresh) > self.pairs.limit:
                self.pairs.clear()
                return self.pairs_stable(before, token)
            ok = []
            for k in (fresh - np.uint64(1)).tolist():
                a, b = self.text_of[k >> 32], self.text_of[k & 0xFFFFFFFF]
                ok.append(merge_encode(a + b, self.score) == [a, b])
            self.pairs.add(fresh, np.array(ok, np.int32))
            got = self.pairs.find(key)
        return got == 1

    def segment_units(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """codes: units of one length as rows. (ids, number of ids) with the ids row after row; all characters must be in the vocabulary."""
        m, n = codes.shape
        mixed = mix(codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(1))
        value = np.full((m, n + 1), LOST)
        value[:, 0] = 0.0
        last = np.full((m, n + 1), -1, np.int64)
        back = np.full((m, n + 1), -1, np.int64)
        rolled = np.zeros((m, n + 1), np.uint64)  # rolled[:, s]: hash of s..p, extended with p
        for p in range(1, n + 1):
            low = max(0, p - self.longest)
            rolled[:, low:p] = rolled[:, low:p] * np.uint64(0x9FB21C651E98DF25) + mixed[:, p - 1 : p]
            for s in range(low, p):
                h = mix(rolled[:, s] + np.uint64(p - s))
                maybe = np.flatnonzero(self.bits[h & np.uint64((1 << 22) - 1)] & (value[:, s] > LOST))
                if not len(maybe):
                    continue
                at = np.searchsorted(self.keys, h[maybe])
                at[at == len(self.keys)] = 0
                right = self.keys[at] == h[maybe]
                rows, token = maybe[right], self.numbers[at[right]]
                if self.kind == "merge":
                    ok = back[rows, p] < 0
                    rows, token = rows[ok], token[ok]
                    if s and len(rows):
                        ok = self.pairs_stable(last[rows, s], token)
                        rows, token = rows[ok], token[ok]
                v = value[rows, s] + self.weight[token]
                ok = v > value[rows, p]
                rows, token = rows[ok], token[ok]
                value[rows, p], last[rows, p], back[rows, p] = v[ok], token, s
        end = np.full(m, n)
        chain, rows = [], np.arange(m)
        while len(rows):
            chain.append((rows, last[rows, end[rows]]))
            end[rows] = back[rows, end[rows]]
            rows = rows[end[rows] > 0]
        counts = np.bincount(np.concatenate([r for r, _ in chain]), minlength=m)
        out = np.empty(counts.sum(), np.int32)
        finish = np.cumsum(counts)
        for k, (r, t) in enumerate(chain):
            out[finish[r] - 1 - k] = t
        return out, counts

    # --- slices of whole texts -----------------------------------------------------------

    def units(self, codes: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        """Starts of the units: at text borders, before a space mark after another character, around characters outside the vocabulary."""
        start = np.zeros(len(codes) + 1, bool)
        start[bounds] = True
        space = codes == ord(SPACE)
        if self.model["splits"]:
            start[1:-1] |= space[1:] & ~space[:-1]
        at = np.searchsorted(self.known, codes)
        at[at == len(self.known)] = 0
        outside = self.known[at] != codes
        start[:-1] |= outside
        start[1:] |= outside
        return np.flatnonzero(start)

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, bounds): the ids of all texts and where each begins."""
        marked = [SPACE + t.replace(" ", SPACE) if t else "" for t in texts]
        codes = np.frombuffer("".join(marked).encode("utf-32-le", "surrogatepass"), np.uint32)
        bounds = np.concatenate([[0], np.cumsum([len(t) for t in marked])]).astype(np.int64)
        if not len(codes):
            return np.zeros(0, np.int32), np.zeros(len(texts) + 1, np.int64)
        cut = self.units(codes, bounds)
        starts, size = cut[:-1], np.diff(cut)
        # hashes of the units from a running sum, as for words
        base = np.uint64(0xD1342543DE82EF95)
        up = np.multiply.accumulate(np.full(len(codes), base, np.uint64))
        down = np.multiply.accumulate(np.full(len(codes), pow(int(base), -1, 1 << 64), np.uint64))
        total = np.concatenate([[np.uint64(0)], np.cumsum(mix(codes.astype(np.uint64) + np.uint64(7)) * up)])
        keys = mix((total[cut[1:]] - total[starts]) * down[starts] + size.astype(np.uint64))
        kinds, example, of = np.unique(keys, return_index=True, return_inverse=True)
        number = self.seen.find(kinds)
        fresh = np.flatnonzero(number < 0)
        if self.seen.used + len(fresh) > self.seen.limit and self.seen.used:
            self._forget()  # bounds the memory of a worker; this slice learns its units anew
            number = self.seen.find(kinds)
            fresh = np.flatnonzero(number < 0)
        self._learn(codes, starts[example[fresh]], size[example[fresh]], kinds[fresh])
        number = self.seen.find(kinds)
        low, many = self.seen_at[number], self.seen_at[number + 1] - self.seen_at[number]
        count = many[of]
        edge = np.concatenate([[0], np.cumsum(count)])
        ids = self.seen_ids[np.repeat(low[of] - edge[:-1], count) + np.arange(edge[-1])]
        return ids, edge[np.searchsorted(cut, bounds)]

    def _keep(self, kinds: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> None:
        """Append segmented units to the store."""
        used, end = self.seen.used, int(self.seen_at[self.seen.used])
        while used + len(kinds) + 1 > len(self.seen_at):
            self.seen_at = np.concatenate([self.seen_at, np.zeros_like(self.seen_at)])
        while end + len(ids) > len(self.seen_ids):
            self.seen_ids = np.concatenate([self.seen_ids, np.zeros_like(self.seen_ids)])
        self.seen_at[used + 1 : used + 1 + len(kinds)] = end + np.cumsum(counts)
        self.seen_ids[end : end + len(ids)] = ids
        self.seen.add(kinds, np.arange(used, used + len(kinds), dtype=np.int32))

    def _learn(self, codes, starts, size, kinds):
        at = np.searchsorted(self.known, codes[starts])
        at[at == len(self.known)] = 0
        inside = (self.known[at] == codes[starts]) & (size <= UNIT)
        for n in np.unique(size[inside]):
            every = np.flatnonzero(inside & (size == n))
            for rows in np.array_split(every, len(every) // 20_000 + 1):
                self._keep(kinds[rows], *self.segment_units(codes[starts[rows][:, None] + np.arange(n)]))
        for r in np.flatnonzero(~inside).tolist():
            text = codes[starts[r] : starts[r] + size[r]].tobytes().decode("utf-32-le", "surrogatepass")
            ids = np.array(self.spell(self.segment(text)), np.int32)
            self._keep(kinds[r : r + 1], ids, np.array([len(ids)]))

    # --- chunks of a giant text -----------------------------------------------------------

    def border_states(self, text: str, cut: int) -> list[tuple[int, int, int]]:
        """(start, end, piece) of all pieces that begin before `cut` and end at it or beyond."""
        out = []
        for s in range(max(0, cut - self.longest), cut):
            for e in range(cut, min(s + self.longest, len(text)) + 1):
                t = self.token(text[s:e])
                if t is not None:
                    out.append((s, e, t))
        return out

    def transfer(self, text: str, left: int, right: int, first: bool, final: bool) -> np.ndarray:
        """Max-plus matrix from the states at `left` to those at `right`; text carries margins on both sides.

        A first chunk has one entry state, the start of the text; a final one the only exit, its end.
        """
        entries = [(0, left, None)] if first else self.border_states(text, left)
        exits = [(0, right, None)] if final else self.border_states(text, right)
        out = np.full((len(entries), len(exits)), LOST)
        for i, (_, at, piece) in enumerate(entries):
            if at > right or at == right and not final and not first:
                # the piece covers the whole chunk
                for j, (s, e, t) in enumerate(exits):
                    if (s, e, t) == entries[i]:
                        out[i, j] = 0.0
                continue
            value, last, back = self.paths(text, at, piece, right)
            for j, (s, e, t) in enumerate(exits):
                if e in value and (final or last[e] == t and back[e] == s):
                    out[i, j] = value[e]
        return out

    def between(self, text: str, left: int, right: int, first: bool, final: bool, entry: int, leave: int) -> list[int]:
        """Pieces of a chunk between two chosen states: those after the entry piece, up to and with the exit piece."""
        state = (0, left, None) if first else self.border_states(text, left)[entry]
        goal = (0, right, None) if final else self.border_states(text, right)[leave]
        if state == goal:
            return []
        _, last, back = self.paths(text, state[1], state[2], right)
        return self.trace(last, back, goal[1])


def max_plus(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a[:, :, None] + b[None, :, :]).max(axis=1) if a.shape[1] else np.full((a.shape[0], b.shape[1]), LOST)


def lattice_of(shared) -> Lattice:
    """The lattice of a broadcast model. A worker process keeps the latest one, warm for its next task, under the model's digest."""
    key, model = shared.value["digest"], shared.value
    store = sys.modules.setdefault("_piece_lattice", types.ModuleType("_piece_lattice"))
    if getattr(store, "key", None) != key:
        store.key, store.lattice = key, None
        store.lattice = Lattice(model)
    return store.lattice


def encoder(shared):
    """(..., text) -> (..., ids): the text is the last column."""

    def work(batches):
        lattice = lattice_of(shared)
        for whole in batches:
            for part in slices([whole], whole.num_columns - 1, TEXT_SLICE):
                ids, edge = lattice.encode([t or "" for t in part.column(part.num_columns - 1).to_pylist()])
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.ListArray.from_arrays(pa.array(edge, pa.int32()), pa.array(ids))], names=[*part.schema.names[:-1], "ids"])

    return work


def transferrer(shared):
    """Chunks -> packed transfer matrices."""

    def work(batches):
        lattice = lattice_of(shared)
        for batch in batches:
            rows = batch.to_pylist()
            out = [lattice.transfer(r["body"].replace(" ", SPACE), r["lo"], r["hi"], r["k"] == 0, r["k"] == r["n"] - 1) for r in rows]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc"), batch.column("k"), pa.array([m.shape[0] for m in out], pa.int32()), pa.array([m.shape[1] for m in out], pa.int32()), pa.array([m.tobytes() for m in out], pa.binary())], names=["doc", "k", "rows", "cols", "matrix"]
            )

    return work


FAN = 16  # matrices combined in one task


def in_order(table: pa.Table) -> tuple[pa.Table, list[np.ndarray]]:
    table = table.sort_by("k")
    return table, [np.frombuffer(m).reshape(r, c) for m, r, c in zip(table["matrix"].to_pylist(), table["rows"].to_pylist(), table["cols"].to_pylist())]


def combine(table: pa.Table) -> pa.Table:
    """Neighbouring matrices of one text -> their product, one node of the next level."""
    table, parts = in_order(table)
    whole = parts[0]
    for m in parts[1:]:
        whole = max_plus(whole, m)
    return pa.table({"doc": table["doc"][:1], "k": table["up"][:1], "rows": pa.array([whole.shape[0]], pa.int32()), "cols": pa.array([whole.shape[1]], pa.int32()), "matrix": pa.array([whole.tobytes()], pa.binary())})


def descend(table: pa.Table) -> pa.Table:
    """Children of one node, with the best values `before` its left border and its exit state `out` -> the same for each child, and its entry state."""
    table, parts = in_order(table)
    before = [np.frombuffer(table["before"][0].as_py())[None, :]]
    for m in parts[:-1]:
        before.append(max_plus(before[-1], m))
    leave, entry = np.zeros(len(parts), np.int32), np.zeros(len(parts), np.int32)
    leave[-1] = table["leave"][0].as_py()
    for k in range(len(parts) - 1, -1, -1):
        entry[k] = int((before[k][0] + parts[k][:, leave[k]]).argmax())
        if k:
            leave[k - 1] = entry[k]
    return pa.table({"doc": table["doc"], "k": table["k"], "before": pa.array([b.tobytes() for b in before], pa.binary()), "entry": pa.array(entry), "leave": pa.array(leave)})


def choose_states(matrices: DataFrame) -> DataFrame:
    """Transfer matrices (doc, k, rows, cols, matrix) of chunks -> doc, k, entry, leave: the states the best path takes at their borders.

    Up a tree of products, FAN nodes a task, until each text is one node; then down again.
    """
    node = "doc string, k int, rows int, cols int, matrix binary"
    levels = [materialize(matrices, "giant-matrices")]
    while levels[-1].where("k > 0").limit(1).count():
        up = levels[-1].withColumn("up", F.expr(f"k div {FAN}").cast("int"))
        levels.append(materialize(up.groupBy("doc", "up").applyInArrow(combine, node), "giant-matrices"))
    # before the text there is one state, at no cost; after it there is one as well
    states = levels[-1].select("doc", "k", F.lit(np.zeros(1).tobytes()).alias("before"), F.lit(0).alias("entry"), F.lit(0).alias("leave"))
    for level in levels[-2::-1] if len(levels) > 1 else levels:
        above = states.select("doc", F.col("k").alias("up"), "before", "leave")
        children = level.withColumn("up", F.expr(f"k div {FAN}").cast("int")).join(above, ["doc", "up"])
        states = materialize(children.groupBy("doc", "up").applyInArrow(descend, "doc string, k int, before binary, entry int, leave int"), "giant-states")
    return states.select("doc", "k", "entry", "leave")


def cutter(chunk_chars: int, margin: int):
    """(doc, text) -> chunks of the marked text with a margin on both sides: one pass over each text."""

    def work(batches):
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                marked = SPACE + text
                n = -(-len(marked) // chunk_chars)
                for at in range(0, n, 64):
                    rows = []
                    for k in range(at, min(n, at + 64)):
                        low = max(0, k * chunk_chars - margin)
                        rows.append((k, marked[low : (k + 1) * chunk_chars + margin], k * chunk_chars - low, min(len(marked), (k + 1) * chunk_chars) - low))
                    ks, bodies, los, his = zip(*rows)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([doc] * len(rows)), pa.array(ks, pa.int32()), pa.array([n] * len(rows), pa.int32()), pa.array(bodies, pa.string()), pa.array(los, pa.int32()), pa.array(his, pa.int32())],
                        names=["doc", "k", "n", "body", "lo", "hi"],
                    )

    return work


def backtracer(shared):
    def work(batches):
        lattice = lattice_of(shared)
        for batch in batches:
            ids = [lattice.spell(lattice.between(r["body"].replace(" ", SPACE), r["lo"], r["hi"], r["k"] == 0, r["k"] == r["n"] - 1, r["entry"], r["leave"])) for r in batch.to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc"), batch.column("k"), pa.array(ids, pa.list_(pa.int32()))], names=["doc", "k", "ids"])

    return work


def share_model(spark, model_path: str):
    """The model's tables, broadcast: one vocabulary, whatever the data."""
    small_batches(spark)
    return model_path if not isinstance(model_path, str) else spark.sparkContext.broadcast(load_model(model_path))


def encode_texts(docs: DataFrame, model_path: str, giant_chars: int = 1_000_000, chunk_chars: int = 50_000) -> DataFrame:
    """doc_id, text, ids (array of int) of every row of `docs` (doc_id, text).

    `model_path` names the model file, or is what share_model() made of it.

    The ids are those of the model's own encoder. Texts longer than `giant_chars` are segmented in
    chunks of `chunk_chars` all over the cluster and put together again.

    Defined cases: null and empty texts have no ids; repeated rows are encoded each; a null doc_id is
    kept; an empty table gives no rows; further columns are ignored.
    """
    spark = docs.sparkSession
    shared = share_model(spark, model_path)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    short = texts.where(F.coalesce(F.length("text"), F.lit(0)) <= giant_chars)
    out = short.select("doc_id", "text", F.col("text").alias("body")).mapInArrow(encoder(shared), "doc_id long, text string, ids array<int>")
    giants = encode_giants(texts, shared, giant_chars, chunk_chars)
    return out if giants is None else out.unionByName(giants)


def encode_giants(texts: DataFrame, shared, giant_chars: int, chunk_chars: int) -> DataFrame | None:
    """doc_id, text, ids of the texts above `giant_chars`, segmented in chunks; None if there are none."""
    giants = texts.where(F.length("text") > giant_chars)
    if giants.isEmpty():
        return None
    margin = shared.value["longest"]
    giants = materialize(giants.withColumn("doc", F.sha2("text", 256)), "giants")
    chunks = giants.select("doc", "text").dropDuplicates(["doc"]).mapInArrow(cutter(chunk_chars, margin), "doc string, k int, n int, body string, lo int, hi int")
    chunks = materialize(chunks.repartition("doc", "k"), "giant-chunks")
    matrices = chunks.mapInArrow(transferrer(shared), "doc string, k int, rows int, cols int, matrix binary")
    traced = chunks.join(choose_states(matrices), ["doc", "k"]).mapInArrow(backtracer(shared), "doc string, k int, ids array<int>")
    whole = traced.groupBy("doc").agg(F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("k", "ids"))), lambda x: x.ids)).alias("ids"))
    return giants.join(whole, "doc").select("doc_id", "text", "ids")


class Speller:
    """Ids back to UTF-8 bytes, by whole arrays."""

    def __init__(self, raw: list[bytes]):
        self.size = np.array([len(x) for x in raw], np.int64)
        self.begin = np.concatenate([[0], np.cumsum(self.size)])
        self.pool = np.frombuffer(b"".join(raw), np.uint8)

    def __call__(self, ids: np.ndarray) -> bytes:
        """The bytes that ids spell, without the space put before every text."""
        many = self.size[ids]
        edge = np.concatenate([[0], np.cumsum(many)])
        text = self.pool[np.repeat(self.begin[ids] - edge[:-1], many) + np.arange(edge[-1])].tobytes()
        return text[1:] if text[:1] == b" " else text


DIGESTS = "doc_id long, n_tokens long, ids_sha256 string, decoded_chars long, decoded_sha256 string, round_trip boolean"


def digests(speller: Speller, doc_ids: pa.Array, texts: list[str], ids: np.ndarray, edge: np.ndarray) -> pa.RecordBatch:
    """Digests of ids and of the texts they spell, for the documents of a slice."""
    rows = []
    for text, a, b in zip(texts, edge[:-1].tolist(), edge[1:].tolist()):
        own = ids[a:b]
        back = speller(own)
        rows.append((b - a, hashlib.sha256(own.astype("<i4").tobytes()).hexdigest(), len(back.decode("utf-8", "replace")), hashlib.sha256(back).hexdigest(), back == text.encode("utf-8", "surrogatepass")))
    n, ids_sha, chars, sha, same = zip(*rows)
    return pa.RecordBatch.from_arrays([doc_ids, pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(chars, pa.int64()), pa.array(sha), pa.array(same)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_chars", "decoded_sha256", "round_trip"])


def round_trip(shared):
    """(doc_id, text) -> digests of its ids and of what they decode to."""

    def work(batches):
        lattice, speller = lattice_of(shared), Speller(shared.value["raw"])
        for part in slices(batches, 1, TEXT_SLICE):
            texts = [t or "" for t in part.column(1).to_pylist()]
            yield digests(speller, part.column(0), texts, *lattice.encode(texts))

    return work


def decoded(shared):
    """(doc_id, text, ids) -> the same digests for ids made elsewhere."""

    def work(batches):
        speller = Speller(shared.value["raw"])
        for batch in batches:
            for i in range(batch.num_rows):
                ids = np.array(batch.column(2)[i].as_py() or [], np.int32)
                yield digests(speller, batch.column(0).slice(i, 1), [batch.column(1)[i].as_py() or ""], ids, np.array([0, len(ids)]))

    return work


def text_decoder(shared):
    def work(batches):
        speller = Speller(shared.value["raw"])
        for batch in batches:
            texts = [speller(np.array(x or [], np.int64)).decode("utf-8", "replace") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return work


def decode_ids(encoded: DataFrame, model_path: str) -> DataFrame:
    """doc_id, text spelled by the ids of each row (doc_id, ids); null ids spell the empty text."""
    shared = share_model(encoded.sparkSession, model_path)
    return encoded.select("doc_id", "ids").mapInArrow(text_decoder(shared), "doc_id long, text string")


def encoded_digests(docs: DataFrame, model_path: str, giant_chars: int = 1_000_000, chunk_chars: int = 50_000) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 (of little-endian 32-bit ids), decoded_chars, decoded_sha256, round_trip.

    round_trip: the ids spell the text again. It is false for a text with the space mark U+2581,
    which the model writes as a space.

    Defined cases: null and empty texts have no ids (n_tokens 0, digests of nothing, round_trip true);
    repeated rows, and rows repeating a doc_id, are encoded each; a null doc_id is kept; an empty table
    gives no rows; further columns are ignored.
    """
    shared = share_model(docs.sparkSession, model_path)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    # ids of ordinary texts are decoded where they are made, so they never leave the worker
    out = texts.where(F.coalesce(F.length("text"), F.lit(0)) <= giant_chars).mapInArrow(round_trip(shared), DIGESTS)
    giants = encode_giants(texts, shared, giant_chars, chunk_chars)
    return out if giants is None else out.unionByName(giants.mapInArrow(decoded(shared), DIGESTS))
