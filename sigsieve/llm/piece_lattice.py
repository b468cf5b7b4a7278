"""SentencePiece encoding, decoding and N-best segmentation over the piece lattice.

Forward Viterbi scores of the lattice are exact heuristics for a backward A* search, which
then yields segmentations in order of score. Where two characters stand side by side in no piece,
no arc crosses, so the lattice of a text factorises into chunks there (words, mostly); each
distinct chunk is searched once and remembered, those new in a run of texts side by side in
lanes. The N best of a whole text
are found by the same search over chunks: only the N-1 chunks of smallest second-best loss can
take part, which bounds that search whatever the length.

Characters without a piece fall back to byte pieces. A literal ``▁`` does so too, so decoding is
an exact inverse for any text.
"""

from __future__ import annotations

import heapq
from bisect import insort
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sigsieve.llm.common import text_batches, worker_memory

SPACE = "▁"
TOKENIZER = "/opt/tokenizers/piece_bpe_32k.model"
BYTE_PENALTY = 10.0
RUN_CHARS = 1 << 18  # of texts whose new chunks are searched together
LANE_CHARS = 1 << 16  # of chunks in lanes at once
LONGEST_LANE = 64  # characters; a longer chunk is searched alone
ESCAPE = "\udc00"  # stands for a literal SPACE inside the lattice; a lone surrogate occurs in no stored text


@dataclass(frozen=True)
class Vocabulary:
    pieces: dict[str, tuple[int, float]]
    starts: dict[str, tuple[float, tuple[int]] | None]  # of every piece and of every start of one
    bytes_: tuple[int, ...]
    byte_score: float
    longest: int
    names: tuple[str, ...]


def load_vocabulary(model_file: str = TOKENIZER) -> Vocabulary:
    """Pieces, ids and scores of a SentencePiece model file, read on the driver.

    A character spelt in bytes costs the least score less a penalty for each byte.
    """
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
    pieces, by, names = {}, {}, []
    for i in range(sp.get_piece_size()):
        piece = sp.id_to_piece(i)
        names.append(piece)
        if sp.is_byte(i):
            by[int(piece[3:5], 16)] = i
        elif not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)) and ESCAPE not in piece and " " not in piece:
            pieces[piece] = (i, float(sp.get_score(i)))
    low = min(s for _, s in pieces.values() if s > -1e8)
    starts: dict = {p[:k]: None for p in pieces for k in range(1, len(p))}
    starts |= {p: (score, (i,)) for p, (i, score) in pieces.items()}
    return Vocabulary(pieces, starts, tuple(by[b] for b in range(256)), low - BYTE_PENALTY, max(map(len, pieces)), tuple(names))


def forward(text: str, v: Vocabulary) -> tuple[list[float], list[list[tuple[int, tuple[float, tuple[int, ...]]]]]]:
    """Best score to reach each position, and the arcs (start, (score, ids)) that end there."""
    n, get = len(text), v.starts.get
    best = [0.0] + [-1e300] * n
    arcs: list[list] = [[] for _ in range(n + 1)]
    for i in range(n):
        here = best[i]
        p = get(text[i], 0)
        if not p:
            c = text[i]
            raw = (SPACE if c == ESCAPE else c).encode("utf-8", "surrogatepass")
            p_ = (v.byte_score * len(raw), tuple(v.bytes_[b] for b in raw))
            arcs[i + 1].append((i, p_))
            if here + p_[0] > best[i + 1]:
                best[i + 1] = here + p_[0]
            if p == 0:
                continue
        j = i + 1
        while p != 0:
            if p:
                arcs[j].append((i, p))
                s = here + p[0]
                if s > best[j]:
                    best[j] = s
            j += 1
            if j > n:
                break
            p = get(text[i:j], 0)
    return best, arcs


def n_best(text: str, v: Vocabulary, n: int) -> list[tuple[float, tuple[int, ...]]]:
    """The n best segmentations of a chunk: backward A* with exact forward heuristics.

    Every hypothesis stands for a segmentation of exactly its estimate, and for others than the
    rest do; so the frontier never needs more hypotheses than results are missing. Ties go to the
    hypothesis made first, arcs being tried in order of their start.
    """
    best, arcs = forward(text, v)
    front = [(-best[-1], 0, len(text), 0.0, None)]
    out, made, missing = [], 0, n
    while front and missing:
        _, _, at, done, path = front.pop(0)
        if at == 0:
            ids: list[int] = []
            while path:
                ids += path[0]
                path = path[1]
            out.append((done, tuple(ids)))
            missing -= 1
            continue
        for start, (score, ids) in arcs[at]:
            loss = -(best[start] + done + score)
            if len(front) >= missing and loss >= front[-1][0]:
                continue
            made += 1
            insort(front, (loss, made, start, done + score, (ids, path)))
            if len(front) > missing:
                front.pop()
    return out


def combine(losses: list[list[float]], n: int) -> list[tuple[float, tuple[tuple[int, int], ...]]]:
    """The n least total losses over choices of one entry per list (entry 0 costs nothing).

    Each result names the lists that don't take entry 0. Best first over choices, each
    extending one list after the last changed one or moving that one on.
    """
    order = sorted((k for k in range(len(losses)) if len(losses[k]) > 1), key=lambda k: (losses[k][1], k))[: n - 1]
    heap, out, made = [(0.0, 0, -1, 0, ())], [], 0
    while heap and len(out) < n:
        loss, _, k, e, chosen = heapq.heappop(heap)
        out.append((loss, tuple(sorted(chosen))))
        if k >= 0 and e + 1 < len(own := losses[order[k]]):
            made += 1
            heapq.heappush(heap, (loss + own[e + 1] - own[e], made, k, e + 1, (*chosen[:-1], (order[k], e + 1))))
        for m in range(k + 1, len(order)):
            made += 1
            heapq.heappush(heap, (loss + losses[order[m]][1], made, m, 1, (*chosen, (order[m], 1))))
    return out


class Splitter:
    """Cuts a text between characters that no piece holds side by side. A space counts as the pieces'
    own sign for it, which would take two bytes a character to hold."""

    def __init__(self, v: Vocabulary):
        pairs = {p[i : i + 2] for p in v.pieces for i in range(len(p) - 1)}
        known = {c: k + 1 for k, c in enumerate(sorted({c for x in pairs for c in x}))}
        self.kind = np.zeros(0x110000, np.uint16)
        self.joined = np.zeros((len(known) + 1, len(known) + 1), bool)
        for c, k in known.items():
            self.kind[ord(c)] = k
        self.kind[ord(" ")] = self.kind[ord(SPACE)]
        for x in pairs:
            self.joined[known[x[0]], known[x[1]]] = True

    def __call__(self, text: str) -> list[str]:
        kind = self.kind[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]
        cuts = (np.flatnonzero(~self.joined[kind[:-1], kind[1:]]) + 1).tolist()
        return [text[i:j] for i, j in zip([0, *cuts], [*cuts, len(text)], strict=True)]


class Lanes:
    """Searches many chunks at once, each in a lane of its own: forward Viterbi, then backward A*.

    The heuristic is exact, so the hypothesis that leads stays ahead back to the start, and the
    least estimate it leaves on the frontier is the second segmentation's. Where another one ties
    with it, the order of ``n_best`` decides, so such a chunk is left to that.
    """

    def __init__(self, v: Vocabulary, kind: np.ndarray):
        self.kind = kind
        node = {p: k + 1 for k, p in enumerate(v.starts)}  # 0: no piece starts so
        got = [v.starts[p] for p in node]
        self.id = np.array([-1, *(x[1][0] if x else -1 for x in got)], np.int32)
        self.score = np.array([0.0, *(x[0] if x else 0.0 for x in got)])
        self.n_kinds = int(kind.max()) + 1
        self.first = np.zeros(self.n_kinds, np.int32)
        steps = {}
        for p, k in node.items():
            own = int(kind[ord(p[-1])])
            if len(p) > 1:
                steps[node[p[:-1]] * self.n_kinds + own] = k
            elif own:
                self.first[own] = k
        self.bits = max(4 * len(steps), 2).bit_length()
        self.key, self.to = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits, np.int32)
        keys = np.array(list(steps), np.int64)
        for h, key, k in zip(self._slot(keys).tolist(), steps, steps.values(), strict=True):
            while self.key[h] >= 0:
                h = (h + 1) & (len(self.key) - 1)
            self.key[h], self.to[h] = key, k

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def _step(self, node: np.ndarray, kind: np.ndarray) -> np.ndarray:
        """The trie's nodes one character further; 0 where there is none."""
        key = node.astype(np.int64) * self.n_kinds + kind
        out = np.zeros(len(key), np.int32)
        at, slot = np.arange(len(key)), self._slot(key)
        while len(at):
            held = self.key[slot]
            hit = held == key
            out[at[hit]] = self.to[slot[hit]]
            on = np.flatnonzero(~hit & (held >= 0))
            at, key, slot = at[on], key[on], (slot[on] + 1) & (len(self.key) - 1)
        return out

    def __call__(self, chunks: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """By blocks: which chunks, their scores, the losses of the second, where their ids end, the ids.

        Chunks that are missing from all blocks are left to ``n_best``.
        """
        size = np.fromiter(map(len, chunks), np.int64, len(chunks))
        short = np.flatnonzero(size <= LONGEST_LANE)
        block = (np.cumsum(size[short]) - 1) // LANE_CHARS
        for own in np.split(short, np.flatnonzero(np.diff(block)) + 1):
            own = own[np.argsort(-size[own], kind="stable")]
            text = "".join([chunks[i] for i in own.tolist()])
            kind = self.kind[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]
            whole = self.id[self.first[kind]] >= 0
            ok = np.ones(len(own), bool)
            ok[np.repeat(np.arange(len(own)), size[own])[~whole]] = False
            if not ok.all():
                kind = kind[np.repeat(ok, size[own])]
                own = own[ok]
            if len(own):
                yield self._search(own, size[own], kind)

    def _search(self, own: np.ndarray, size: np.ndarray, kind: np.ndarray):
        """Chunks by falling size. A place is a depth and a lane, the lanes of a depth side by side, so
        the places that one depth's arcs end at lie together and all of them start at smaller depths."""
        n, deepest = len(size), int(size[0])
        width = np.searchsorted(-size, -np.arange(deepest + 1), "right")  # lanes that reach a depth
        base = np.concatenate([[0], np.cumsum(width)])
        lane = np.repeat(np.arange(n), size)
        depth = np.arange(len(lane)) - np.repeat(np.cumsum(size) - size, size)
        at, node = np.arange(len(kind)), self.first[kind]
        arcs = []
        for k in range(1, deepest + 1):
            is_piece = self.id[node] >= 0
            x, d = at[is_piece], depth[at[is_piece]]
            arcs.append(((base[d + k] + lane[x]) * LONGEST_LANE + d, base[d] + lane[x], node[is_piece]))
            go = depth[at] + k < size[lane[at]]
            at, node = at[go], node[go]
            node = self._step(node, kind[at + k])
            at, node = at[node > 0], node[node > 0]
            if not len(at):
                break
        ends, starts, nodes = (np.concatenate(x) for x in zip(*arcs, strict=True))
        order = np.argsort(ends)  # by place of the end, then by depth of the start
        end, start, node = ends[order] // LONGEST_LANE, starts[order], nodes[order]
        score = self.score[node]
        first = np.searchsorted(end, np.arange(base[1], base[-1] + 1))  # of the arcs that end at a place
        best = np.zeros(base[-1])
        for d in range(1, deepest + 1):
            i = first[base[d] - base[1] : base[d + 1] - base[1] + 1]
            a, b = i[0], i[-1]
            best[base[d] : base[d + 1]] = np.maximum.reduceat(best[start[a:b]] + score[a:b], i[:-1] - a)
        place = base[size] + np.arange(n)
        done, rest = np.zeros(n), np.full(n, np.inf)
        tied = np.zeros(n, bool)
        live, path = np.arange(n), []
        while len(live):
            a = first[place[live] - base[1]]
            count = first[place[live] - base[1] + 1] - a
            group = np.cumsum(count) - count
            arc = np.arange(int(count.sum())) + np.repeat(a - group, count)
            loss = -(best[start[arc]] + np.repeat(done[live], count) + score[arc])
            least = np.minimum.reduceat(loss, group)
            hits = np.flatnonzero(loss == np.repeat(least, count))
            of = np.repeat(np.arange(len(live)), count)[hits]
            lead = hits[np.concatenate([[True], of[1:] != of[:-1]])]  # the first of each lane
            loss[lead] = np.inf
            rest[live] = np.minimum(rest[live], np.minimum.reduceat(loss, group))
            tied[live] |= rest[live] <= least
            took = arc[lead]
            path.append((live, self.id[node[took]]))
            done[live] += score[took]
            place[live] = start[took]
            live = live[place[live] >= base[1]]
        lanes = np.concatenate([x for x, _ in reversed(path)])
        order = np.argsort(lanes, kind="stable")
        keep = ~tied[lanes[order]]
        ids = np.concatenate([x for _, x in reversed(path)])[order][keep]
        ends = np.cumsum(np.bincount(lanes, minlength=n)[~tied])
        return own[~tied], done[~tied], (done + rest)[~tied], ends, ids


class Encoder:
    """Encodes texts with a memory of chunks, bounded in characters.

    A chunk's best segmentation and the loss of its second are kept; further ones are searched
    again for the few chunks that a text's N best can change.
    """

    def __init__(self, v: Vocabulary, n: int, memory: int = 5_000_000):
        self.v, self.n, self.memory = v, n, memory
        self.split = Splitter(v)
        self.lanes = Lanes(v, self.split.kind)
        self.no: dict[str, int] = {}
        self.table = piece_bytes(v)
        self._clear()

    def decode(self, ids) -> str:
        return decode_ids(ids, self.table)

    def _clear(self) -> None:
        self.no.clear()
        self.full: dict[str, list] = {}
        self.flat = np.zeros(4096, np.int32)  # ids of all chunks
        self.at, self.size = np.zeros(1024, np.int64), np.zeros(1024, np.int32)  # a chunk's own
        self.score, self.second, self.exact = np.zeros(1024), np.zeros(1024), np.zeros(1024, bool)
        self.held = 0

    def _all(self, chunk: str) -> list[tuple[float, tuple[int, ...]]]:
        """All n best of a chunk; those of small loss come up in many texts."""
        got = self.full.get(chunk)
        if got is None:
            got = self.full[chunk] = n_best(chunk.replace(" ", SPACE), self.v, self.n)
            self.held += 8 * len(chunk)
        return got

    def _store(self, chunks: list[str], ids: np.ndarray, size: np.ndarray, score: np.ndarray, second: np.ndarray) -> None:
        k, end = len(self.no), int(self.at[len(self.no) - 1] + self.size[len(self.no) - 1]) if self.no else 0
        ends = np.cumsum(size)
        pieces, exact, i = [self.table[x] for x in ids.tolist()], [], 0
        for c, j in zip(chunks, ends.tolist(), strict=True):
            exact.append(b"".join(pieces[i:j]) == c.replace(ESCAPE, SPACE).encode("utf-8"))
            i = j
        self.flat = put(self.flat, end, ids)
        self.at, self.size = put(self.at, k, end + ends - size), put(self.size, k, size)
        self.score, self.second, self.exact = put(self.score, k, score), put(self.second, k, second), put(self.exact, k, exact)
        self.held += sum(map(len, chunks))
        self.no.update(zip(chunks, range(k, k + len(chunks)), strict=True))

    def _add(self, chunks: list[str]) -> None:
        """Searches new chunks for their best and the loss of their second."""
        for own, score, second, ends, ids in self.lanes(chunks):
            self._store([chunks[k] for k in own.tolist()], ids, np.diff(ends, prepend=0), score, second)
        for chunk in chunks:
            if chunk not in self.no:
                best = n_best(chunk.replace(" ", SPACE), self.v, min(self.n, 2))
                second = best[0][0] - best[1][0] if len(best) > 1 else np.inf
                self._store([chunk], np.array(best[0][1], np.int32), np.array([len(best[0][1])]), [best[0][0]], [second])

    def chunks(self, texts: list[str]) -> list[tuple[list[str], list[int]]]:
        """Chunks of each text and their numbers, which hold until the next call."""
        if self.held > self.memory:
            self._clear()
        parts = [self.split(" " + t.replace(SPACE, ESCAPE)) if t else [] for t in texts]
        no = self.no
        new = [c for c in dict.fromkeys(chain.from_iterable(parts)) if c not in no]
        if new:
            self._add(new)
        return [(p, [no[c] for c in p]) for p in parts]

    def encode_all(self, texts: Iterable[str | None]) -> Iterator[tuple | None]:
        """``encode`` of each text in turn (None of None), new chunks being searched for runs of texts."""
        for run in runs(texts):
            for t, (parts, own) in zip(run, self.chunks(run), strict=True):
                yield None if t is None else self._encode(parts, own)

    def encode(self, text: str) -> tuple[np.ndarray, list[float], list[dict[int, tuple[int, ...]]], np.ndarray, bool]:
        """Best ids, the scores of the n best, what each changes (chunk: ids), the chunk numbers, and
        whether the best decodes to the text (which it does if every chunk's does)."""
        return self._encode(*self.chunks([text])[0])

    def _encode(self, parts: list[str], own: list[int]) -> tuple[np.ndarray, list[float], list[dict[int, tuple[int, ...]]], np.ndarray, bool]:
        own = np.array(own, np.int64)
        size = self.size[own]
        before = np.cumsum(size) - size
        ids = self.flat[np.repeat(self.at[own] - before, size) + np.arange(int(size.sum()))]
        total = float(self.score[own].sum())
        few: list[int] = []
        if self.n > 1 and len(own):
            loss = self.second[own]
            if len(own) >= self.n:
                bar = np.partition(loss, self.n - 2)[self.n - 2]
                order = np.concatenate([np.flatnonzero(loss < bar), np.flatnonzero(loss == bar)[: self.n]])
                few = order[np.argsort(loss[order], kind="stable")][: self.n - 1].tolist()
            else:
                few = list(range(len(own)))
            few = [i for i in few if loss[i] < np.inf]
        found = [self._all(parts[i]) for i in few]
        picks = combine([[b[0][0] - s for s, _ in b] for b in found], self.n)
        changes = [{few[i]: found[i][e][1] for i, e in chosen} for _, chosen in picks]
        return ids, [total - loss for loss, _ in picks], changes, own, bool(self.exact[own].all())

    def replacements(self, own: np.ndarray, changes: list[dict[int, tuple[int, ...]]]) -> list[list[tuple[int, int, tuple[int, ...]]]]:
        """What each of the others than the best replaces: (place in the best's ids, how many, by which ids)."""
        if len(changes) < 2:
            return []
        size = self.size[own]
        start = np.cumsum(size) - size
        return [[(int(start[i]), int(size[i]), c[i]) for i in sorted(c)] for c in changes[1:]]

    def segmentation(self, own: np.ndarray, changes: dict[int, tuple[int, ...]]) -> list[int]:
        """Ids of one of the n best: its changes put into the best."""
        return [int(x) for i, k in enumerate(own) for x in (changes[i] if i in changes else self.flat[self.at[k] : self.at[k] + self.size[k]])]


def put(held: np.ndarray, n: int, new) -> np.ndarray:
    """An array of n values in use with more behind them, made longer if need be."""
    if n + len(new) > len(held):
        held = np.concatenate([held, np.zeros(max(len(held), len(new)), held.dtype)])
    held[n : n + len(new)] = new
    return held


def runs(texts: Iterable[str | None]) -> Iterator[list[str | None]]:
    """Texts in runs of at most RUN_CHARS characters (a longer one is a run of its own)."""
    run, size = [], 0
    for t in texts:
        if run and size + len(t or "") > RUN_CHARS:
            yield run
            run, size = [], 0
        run.append(t)
        size += len(t or "")
    if run:
        yield run


def piece_bytes(v: Vocabulary) -> list[bytes]:
    """What each id stands for in UTF-8."""
    out = [name.replace(SPACE, " ").encode() for name in v.names]
    for b, k in enumerate(v.bytes_):
        out[k] = bytes([b])
    return out


def decode_ids(ids, table: list[bytes]) -> str:
    """The text of a sequence of ids: the exact inverse of encoding."""
    return b"".join([table[k] for k in ids])[1:].decode("utf-8", "replace")


CHANGE = T.StructType([T.StructField("at", T.IntegerType()), T.StructField("n", T.IntegerType()), T.StructField("ids", T.ArrayType(T.IntegerType()))])
RESULT = T.StructType([T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("scores", T.ArrayType(T.DoubleType())), T.StructField("others", T.ArrayType(T.ArrayType(CHANGE))), T.StructField("exact", T.BooleanType())])


def _lists(ends: list[int], values: pa.Array) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), values)


def decodes(enc: Encoder, text: str, best: list[int], others: list[list[tuple[int, int, tuple[int, ...]]]]) -> bool:
    """Whether all segmentations decode to the text: the best as a whole, the others where they differ."""
    table = enc.table
    own = [table[k] for k in best]
    raw = b"".join(own)
    if raw[1:] != text.encode("utf-8"):
        return False
    return all(b"".join([table[k] for k in ids]) == b"".join(own[at : at + n]) for other in others for at, n, ids in other)


def encoder(spark, model_file: str = TOKENIZER, n: int = 4):
    """Column function: struct (ids of the best, scores of the n best, what the others replace in the
    best's ids, whether all of them decode to the text)."""
    text_batches(spark)
    shared = spark.sparkContext.broadcast(load_vocabulary(model_file))

    @F.arrow_udf(RESULT)
    def run(text: pa.Array) -> pa.Array:
        memory = worker_memory()
        if (model_file, n) not in memory:
            memory[model_file, n] = Encoder(shared.value, n)
        enc = memory[model_file, n]
        ids, ends, scores, send, exact = [], [0], [], [0], []
        oend, cend, iend, at, size, new = [0], [0], [0], [], [], []
        for t, got in zip(text, enc.encode_all(t.as_py() for t in text), strict=True):
            if got is None:
                ids.append(np.zeros(0, np.int32))
                exact.append(None)
            else:
                best, values, changes, own, _ = got
                ids.append(best)
                scores += values
                others = enc.replacements(own, changes)
                exact.append(decodes(enc, t.as_py(), best.tolist(), others))
                for other in others:
                    for a, k, x in other:
                        at.append(a)
                        size.append(k)
                        new += x
                        iend.append(len(new))
                    cend.append(len(at))
            ends.append(ends[-1] + len(ids[-1]))
            send.append(len(scores))
            oend.append(len(cend) - 1)
        none = pa.array([x is None for x in exact], pa.bool_())
        a = _lists(ends, pa.array(np.concatenate([np.zeros(0, np.int32), *ids])))
        b = _lists(send, pa.array(scores, pa.float64()))
        change = pa.StructArray.from_arrays([pa.array(at, pa.int32()), pa.array(size, pa.int32()), _lists(iend, pa.array(new, pa.int32()))], ["at", "n", "ids"])
        c = _lists(oend, _lists(cend, change))
        return pa.StructArray.from_arrays([a, b, c, pa.array(exact, pa.bool_())], fields=[pa.field("ids", a.type), pa.field("scores", b.type), pa.field("others", c.type), pa.field("exact", pa.bool_())], mask=none)

    return run


def tokenise(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model_file: str = TOKENIZER, n: int = 4) -> DataFrame:
    """(id, n_pieces, ids, scores, others, exact) per row: best segmentation, the n best scores and the others.

    ``others`` has an entry for ranks 2..n: from place ``at`` (from 0) of the best's ids, ``n`` give way
    to ``ids``. ``segmentations`` writes them out. A null text has null results and 0 pieces; an empty one has no pieces and one score, 0.
    Repeated rows give repeated results, null ids stay, other columns are ignored and an
    empty table gives an empty result. ``exact`` tells that decoding any of the n gives the text back.
    """
    got = docs.select(F.col(id_col), encoder(docs.sparkSession, model_file, n)(F.col(text_col)).alias("r"))
    return got.select(id_col, F.coalesce(F.size("r.ids"), F.lit(0)).alias("n_pieces"), "r.ids", "r.scores", "r.others", "r.exact")


def segmentations(tokens: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, rank, score, ids) of all segmentations of ``tokenise``'s rows; none for a null text."""
    rows = tokens.select(id_col, "ids", "scores", F.concat(F.array(F.array().cast(T.ArrayType(CHANGE))), "others").alias("all"))
    rows = rows.select(id_col, "ids", F.posexplode(F.arrays_zip(F.col("scores").alias("score"), F.col("all").alias("change"))).alias("k", "own"))
    start = F.struct(F.lit(0).alias("done"), F.array().cast("array<int>").alias("ids"))
    step = lambda x, c: F.struct((c["at"] + c["n"]).alias("done"), F.concat(x["ids"], F.slice("ids", x["done"] + 1, c["at"] - x["done"]), c["ids"]).alias("ids"))
    rest = lambda x: F.concat(x["ids"], F.slice(F.col("ids"), x["done"] + 1, F.size(F.col("ids"))))
    return rows.select(id_col, (F.col("k") + 1).alias("rank"), F.col("own.score").alias("score"), F.aggregate("own.change", start, step, rest).alias("ids"))


def detokenise(tokens: DataFrame, ids_col: str = "ids", out_col: str = "text", model_file: str = TOKENIZER) -> DataFrame:
    """Adds the text of a column of ids; null ids give a null text."""
    shared = tokens.sparkSession.sparkContext.broadcast(piece_bytes(load_vocabulary(model_file)))

    @F.arrow_udf(T.StringType())
    def run(ids: pa.Array) -> pa.Array:
        return pa.array([None if x is None else decode_ids(x, shared.value) for x in ids.to_pylist()], pa.string())

    return tokens.withColumn(out_col, run(F.col(ids_col)))
