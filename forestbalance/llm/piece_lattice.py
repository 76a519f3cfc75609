"""SentencePiece encoding and decoding by N-best search over the piece lattice.

A text becomes chunks, a run of word marks and what follows up to the next mark; no piece of the vocabulary crosses a chunk.
In a chunk, a forward Viterbi pass gives the best score of every prefix. These scores are exact heuristics for an A* search
backward from the end, which yields segmentations in order of score. Best segmentations of a text join the chunks' best;
its next ones change the chunks that lose least.
"""

from __future__ import annotations

import heapq
import math
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows
from .merge_kernel import NONE, WIDTHS, PairTable
from .word_table import Words, WordTable, kinds, spread

MARK = "▁"
CHUNK = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
BYTE = re.compile(r"<0x([0-9A-F]{2})>")
#: Distinct chunks a task remembers.
REMEMBERED = 500_000
#: Bytes of text that a task encodes at a time.
AT_ONCE = 4_000_000
#: Chunks are kept without their first mark; this, which no UTF-8 has, stands for one that is nothing else.
ONLY_MARK = b"\xff"
BETWEEN_SPACES = kinds(b" ")


class PieceLattice:
    """Segmentations over the pieces of a .model file, with byte pieces for characters that no piece has.

    The score of a segmentation is the sum of its pieces' scores; a byte piece costs more than any other. Ties go to the
    segmentation whose last pieces are longer.
    """

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.pieces: dict[str, tuple[int, float]] = {}
        self.bytes: dict[int, int] = {}
        self.names: list[str] = []
        for i in range(len(model)):
            name = model.id_to_piece(i)
            self.names.append(name)
            if model.is_byte(i):
                self.bytes[int(BYTE.fullmatch(name)[1], 16)] = i
            elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
                if MARK in name.lstrip(MARK):
                    raise ValueError("pieces across words are not supported")
                self.pieces[name] = (i, model.get_score(i))
        self.unknown = model.unk_id()
        # Every beginning of a piece: None, or the piece itself where it is one.
        self.walk: dict = {p[:k]: None for p in self.pieces for k in range(1, len(p))}
        self.walk |= {p: ((i,), x) for p, (i, x) in self.pieces.items()}
        self.byte_score = min(s for _, s in self.pieces.values()) - 10
        self.letters = {p for p in self.pieces if len(p) == 1}
        # The same walk as a table of (node, character): nodes are numbered in the order of their strings.
        names = ["", *sorted(self.walk)]
        node = {x: k for k, x in enumerate(names)}
        self.step = PairTable([node[x[:-1]] for x in names[1:]], [ord(x[-1]) for x in names[1:]], range(1, len(names)))
        own = [self.pieces.get(x, (-1, 0.0)) for x in names]
        self.piece_of, self.score_of = np.array([i for i, _ in own], np.int32), np.array([s for _, s in own])
        spelt = [bytes([int(b[1], 16)]) if (b := BYTE.fullmatch(x)) else x.replace(MARK, " ").encode() for x in self.names]
        self.spelt = np.frombuffer(b"".join(spelt), np.uint8)
        self.spelt_size = np.fromiter(map(len, spelt), np.int64, len(spelt))
        self.spelt_at = np.cumsum(self.spelt_size) - self.spelt_size

    def _forward(self, chars: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, ...]:
        """For chunks as columns of characters: best and second-best score of each prefix, and the best's last piece (or minus
        one minus the character spelt in bytes) and where it begins. Ends are visited as ``lattice`` does, so ties agree."""
        width, n = chars.shape
        best, second = np.full((2, width + 1, n), -np.inf)
        best[0] = 0.0
        via, back = np.zeros((2, width + 1, n), np.int32)

        def meet(rows: np.ndarray, end: int, x: np.ndarray, x2: np.ndarray, piece: np.ndarray, start: int) -> None:
            b = best[end, rows]
            second[end, rows] = np.maximum(np.minimum(b, x), np.maximum(second[end, rows], x2))
            up = np.flatnonzero(x > b)
            to = rows[up]
            best[end, to], via[end, to], back[end, to] = x[up], piece[up], start

        for start in range(width):
            rows = np.flatnonzero(size > start)
            if not len(rows):
                break
            node = self.step(np.zeros(len(rows), np.int32), chars[start, rows])
            # No piece is this character alone: its bytes are an edge, met last as the shortest into its end.
            lone = np.where(node == NONE, -1, self.piece_of[np.where(node == NONE, 0, node)]) < 0
            spelt = rows[lone]
            end = start + 1
            while True:
                go = node != NONE
                rows, node = rows[go], node[go]
                if not len(rows):
                    break
                piece = self.piece_of[node]
                hit = piece >= 0
                own, score = rows[hit], self.score_of[node[hit]]
                meet(own, end, best[start, own] + score, second[start, own] + score, piece[hit], start)
                go = size[rows] > end
                rows, node = rows[go], node[go]
                if not len(rows):
                    break
                node = self.step(node, chars[end, rows])
                end += 1
            if len(spelt):
                c = chars[start, spelt].astype(np.int64)
                score = self.byte_score * (1 + (c >= 0x80) + (c >= 0x800) + (c >= 0x10000))
                meet(spelt, start + 1, best[start, spelt] + score, second[start, spelt] + score, -1 - c, start)
        return best, second, via, back

    def best_of(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray, dict[str, np.ndarray]]:
        """Ids of the best segmentations one after the other, how many each has, and by name their ``score`` and the ``loss``
        of the second best (infinite if there is none)."""
        size = np.fromiter(map(len, chunks), np.int64, len(chunks))
        data = np.frombuffer("".join(chunks).encode("utf-32-le"), "<u4")
        at = np.cumsum(size) - size
        counts, score, loss, parts = np.zeros(len(chunks), np.int64), np.zeros(len(chunks)), np.full(len(chunks), np.inf), []
        low = 0
        for width in WIDTHS:
            own = np.flatnonzero((size > low) & (size <= width))
            low = width
            if not len(own):
                continue
            col, n = np.arange(width)[:, None], np.arange(len(own))
            chars = data[np.where(col < size[own], at[own] + col, 0)]
            best, second, via, back = self._forward(chars, size[own])
            score[own] = best[size[own], n]
            loss[own] = score[own] - second[size[own], n]
            # Back from the end, one piece of every chunk at a time.
            pos, made = size[own].copy(), []
            while (live := np.flatnonzero(pos)).size:
                step = np.zeros(len(own), np.int64)
                step[live] = via[pos[live], live]
                counts[own[live]] += 1
                pos[live] = back[pos[live], live]
                made.append(step)
            order = np.array(made)[::-1]
            parts.append((own, order.T[np.arange(len(order)) >= len(order) - counts[own][:, None]]))
        for k in np.flatnonzero(size > WIDTHS[-1]).tolist():
            (top, ids), *more = self.n_best(chunks[k], 2)
            counts[k], score[k] = len(ids), top
            if more:
                loss[k] = top - more[0][0]
            parts.append((np.array([k]), np.array(ids, np.int64)))
        begin = np.cumsum(counts) - counts
        out = np.empty(int(counts.sum()), np.int64)
        for own, ids in parts:
            out[spread(begin[own], counts[own])] = ids
        if (spelt := np.flatnonzero(out < 0)).size:
            letters = [chr(-1 - c).encode() for c in out[spelt].tolist()]
            longer = np.ones(len(out), np.int64)
            longer[spelt] = np.fromiter(map(len, letters), np.int64, len(letters))
            wide = np.repeat(out, longer)
            wide[np.repeat(out < 0, longer)] = [self.bytes.get(b, self.unknown) for x in letters for b in x]
            counts = np.bincount(np.repeat(np.arange(len(chunks)), counts), longer, len(chunks)).astype(np.int64)
            out = wide
        return out.astype(np.int32), counts, {"score": score, "loss": loss}

    def spell(self, ids: np.ndarray) -> np.ndarray:
        """The bytes of pieces one after the other, marks as spaces."""
        return self.spelt[spread(self.spelt_at[ids], self.spelt_size[ids])] if len(ids) else np.empty(0, np.uint8)

    def lattice(self, chunk: str) -> tuple[list[list[tuple[int, tuple[int, ...], float]]], list[float]]:
        """For each end the edges (start, ids, score) into it, the longest first, and the best score of each prefix."""
        size = len(chunk)
        into: list[list] = [[] for _ in range(size + 1)]
        ahead = [-math.inf] * (size + 1)
        ahead[0] = 0.0
        get, letters = self.walk.get, self.letters
        for start in range(size):
            base = ahead[start]
            for end in range(start + 1, size + 1):
                hit = get(chunk[start:end], 0)
                if hit is None:
                    continue
                if not hit:
                    break
                ids, score = hit
                into[end].append((start, ids, score))
                score += base
                if score > ahead[end]:
                    ahead[end] = score
            if chunk[start] not in letters:
                ids = tuple(self.bytes.get(b, self.unknown) for b in chunk[start].encode())
                score = self.byte_score * len(ids)
                into[start + 1].append((start, ids, score))
                ahead[start + 1] = max(ahead[start + 1], base + score)
        return into, ahead

    def n_best(self, chunk: str, n: int) -> list[tuple[float, tuple[int, ...]]]:
        """The n best segmentations of a chunk, best first; fewer if there are fewer."""
        size = len(chunk)
        edges, ahead = self.lattice(chunk)
        if n == 1:
            out: list[tuple[int, ...]] = []
            at = size
            while at:
                want = ahead[at]
                at, ids, _ = next(e for e in edges[at] if ahead[e[0]] + e[2] == want)
                out.append(ids)
            return [(ahead[size], tuple(i for ids in reversed(out) for i in ids))]
        found: list = []
        # (-(best score through this node), order, score behind, position, pieces behind as a linked list)
        agenda = [(-ahead[size], 0, 0.0, size, None)]
        order = 0
        while agenda and len(found) < n:
            _, _, behind, at, tail = heapq.heappop(agenda)
            if not at:
                ids: list[int] = []
                while tail:
                    ids += tail[0]
                    tail = tail[1]
                found.append((behind, tuple(ids)))
                continue
            for start, own, x in edges[at]:
                order += 1
                heapq.heappush(agenda, (-(ahead[start] + x + behind), order, x + behind, start, (own, tail)))
        return found

    def decode(self, ids) -> str:
        """Text of ids: bytes joined, marks as spaces, the first mark dropped."""
        out = bytearray()
        for i in ids:
            name = self.names[i]
            if byte := BYTE.fullmatch(name):
                out.append(int(byte[1], 16))
            else:
                out += name.encode()
        text = out.decode("utf-8", "replace").replace(MARK, " ")
        return text[1:] if text.startswith(" ") else text


def chunks(text: str) -> list[str]:
    """The chunks of a text, with the mark that encoding puts before it; none for an empty text."""
    return CHUNK.findall(MARK + text.replace(" ", MARK)) if text else []


def best_sums(losses: list[tuple[int, list[float]]], n: int) -> list[tuple[float, tuple]]:
    """The n smallest sums of one loss per place (0 for its first choice): (sum, ((place, choice), ...)), smallest first."""
    kept: list[tuple[float, tuple]] = [(0.0, ())]
    for place, own in losses:
        kept = heapq.nsmallest(n, ((s + x, (*c, (place, k)) if k else c) for s, c in kept for k, x in enumerate(own)), key=lambda t: t[0])
    return kept


class Encoder:
    """N-best encoding of whole texts. Chunks are learned once: their best segmentation and what the second one loses. Only the
    n - 1 chunks of a text that lose least can differ in its n best, and only those are searched for more than the best."""

    def __init__(self, path: str, n: int, remembered: int = REMEMBERED):
        self.lattice, self.n = PieceLattice(path), n
        self.table = WordTable(self._learn, remembered)
        self.searched: dict[bytes, list] = {}
        self.remembered = remembered

    def _learn(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray, dict]:
        return self.lattice.best_of([MARK + ("" if w == ONLY_MARK else w.decode()) for w in words])

    def _choices(self, word: bytes) -> list[tuple[float, np.ndarray]]:
        """(loss, ids) of the n best segmentations of a chunk."""
        found = self.searched.get(word)
        if found is None:
            if len(self.searched) > self.remembered // 4:
                self.searched.clear()
            best = self.lattice.n_best(MARK + ("" if word == ONLY_MARK else word.decode()), self.n)
            found = self.searched[word] = [(best[0][0] - s, np.array(i, np.int32)) for s, i in best]
        return found

    @staticmethod
    def words_of(text: str) -> bytes:
        """The chunks of a text without their first marks, set apart by spaces."""
        if MARK in text or "  " in text or text[:1] == " " or text[-1:] == " ":
            return b" ".join(c[1:].encode() or ONLY_MARK for c in chunks(text))
        return text.encode()

    def __call__(self, texts: list[str]) -> list[list[tuple[float, np.ndarray]]]:
        """For each text its n best (score, ids), best first; one of score 0 without ids for an empty text."""
        words = Words([self.words_of(t) for t in texts], BETWEEN_SPACES)
        rows = self.table.look_up(words)
        if not len(rows):
            return [[(0.0, np.empty(0, np.int32))] for _ in texts]
        score, loss, count = (self.table.columns[c][rows] for c in ("score", "loss", "count"))
        ids, ends = self.table.ids(rows), np.append(0, np.cumsum(count))
        out = []
        for a, b in zip(words.begin.tolist(), words.begin[1:].tolist()):
            total, first = float(score[a:b].sum()), ids[ends[a] : ends[b]]
            most = min(self.n - 1, b - a)
            if not most:
                out.append([(total, first)])
                continue
            least = a + (np.array([int(loss[a:b].argmin())]) if most == 1 else np.lexsort((np.arange(b - a), loss[a:b]))[:most])
            changed = [(int(i), self._choices(w)) for i, w in zip(least, words.bytes(least)) if np.isfinite(loss[i])]
            found = []
            for lost, changes in best_sums([(k, [x for x, _ in own]) for k, (_, own) in enumerate(changed)], self.n):
                parts, at = [], a
                for place, ids_there in sorted((changed[k][0], changed[k][1][c][1]) for k, c in changes):
                    parts += [ids[ends[at] : ends[place]], ids_there]
                    at = place + 1
                found.append((total - lost, np.concatenate([*parts, ids[ends[at] : ends[b]]]) if parts else first))
            out.append(found)
        return out


_encoders: dict[tuple[str, int, int], Encoder] = {}


def encoder(path: str, n: int, remembered: int = REMEMBERED) -> Encoder:
    key = (path, n, remembered)
    if key not in _encoders:
        _encoders[key] = Encoder(path, n, remembered)
    return _encoders[key]


_KIND = pa.list_(pa.struct([("score", pa.float64()), ("ids", pa.list_(pa.int32()))]))


def encode_pieces(docs: DataFrame, model_path: str, n: int = 2, text_col: str = "text", remembered: int = REMEMBERED) -> DataFrame:
    """``docs`` with ``segmentations``: the n best (score, ids) of the whole text, best first.

    Null and empty texts have one empty segmentation of score 0. The model file must be readable on every executor.
    """

    def worker():
        encode = encoder(model_path, n, remembered)
        return lambda texts: [([{"score": s, "ids": i} for s, i in found],) for found in encode([t or "" for t in texts])]

    return map_rows(docs, F.col(text_col), worker, [("segmentations", "array<struct<score:double,ids:array<int>>>", _KIND)], AT_ONCE)


def decode_pieces(rows: DataFrame, model_path: str, ids_col: str = "ids") -> DataFrame:
    """``rows`` with ``decoded``, the text of an array of ids; null ids give null."""

    def worker():
        lattice = encoder(model_path, 1).lattice
        return lambda given: [(None if ids is None else lattice.decode(ids),) for ids in given]

    return map_rows(rows, F.col(ids_col), worker, [("decoded", "string", pa.string())])


def encoding_digest(docs: DataFrame, model_path: str, n: int = 2, text_col: str = "text", id_col: str = "doc_id", remembered: int = REMEMBERED) -> DataFrame:
    """One row per document: id, n_pieces, score, ids_crc32 of the best segmentation, ``next_scores`` and ``next_crc32`` of the
    others, and ``round_trip``: whether decoding the best ids gives the text (a word mark in the text itself reads back as a
    space, so such texts do not).
    """

    def worker():
        encode = encoder(model_path, n, remembered)

        def act(texts: list) -> list[tuple]:
            texts = [t or "" for t in texts]
            out = []
            for t, ((score, ids), *more) in zip(texts, encode(texts)):
                back = encode.lattice.spell(ids).tobytes()
                same = (back[1:] if back[:1] == b" " else back) == t.encode()
                out.append((len(ids), score, crc(ids), [s for s, _ in more], [crc(i) for _, i in more], same))
            return out

        crc = lambda ids: zlib.crc32(ids.astype("<i4", copy=False).tobytes())
        return act

    fields = [
        ("n_pieces", "bigint", pa.int64()),
        ("score", "double", pa.float64()),
        ("ids_crc32", "bigint", pa.int64()),
        ("next_scores", "array<double>", pa.list_(pa.float64())),
        ("next_crc32", "array<bigint>", pa.list_(pa.int64())),
        ("round_trip", "boolean", pa.bool_()),
    ]
    named = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return map_rows(named, F.col("text"), worker, fields, AT_ONCE).drop("text").withColumnRenamed("doc_id", id_col)
