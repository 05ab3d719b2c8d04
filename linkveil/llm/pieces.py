"""SentencePiece encoding and decoding by suffix-array matching.

A text is normalised as the model says, cut before each run of meta blanks (no piece holds one after another character),
and the words that a worker doesn't know yet are concatenated. The suffixes of that text are sorted as deep as the longest
piece (by doubling ranks), every piece is located by two binary searches, and its occurrences become edges (position, length,
piece), sorted by position. Relaxing the edges gives the ids: for a unigram model the best path over positions; for a merge
model, whose ids are not a best path, the edges that join two neighbouring symbols are applied by score, leftmost first.
The ids of known words come from a memo of bounded size. Characters no piece covers become byte pieces.

Defined results: a null or empty text has no ids. Ids decode to the text they came from. Repeated rows and null doc_ids give
rows; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from functools import lru_cache
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from linkveil.llm.arrow import narrow, slices
from linkveil.llm.tokens import default_path
from linkveil.runtime import ship

META = "▁"
MERGE, UNIGRAM = "merge", "unigram"
WORD = re.compile(f"{META}+[^{META}]*|[^{META}]+")


class PieceTable:
    """Pieces with scores, byte pieces and the normaliser's flags."""

    def __init__(self, pieces: list[str], scores: list[float], kind: str, byte_ids: dict[int, int], unknown: int = 0, dummy_prefix: bool = True, normalise=None, others: frozenset[int] = frozenset()):
        self.pieces, self.scores, self.kind, self.byte_ids, self.unknown = pieces, scores, kind, byte_ids, unknown
        self.dummy_prefix, self.normalise, self.others = dummy_prefix, normalise, others
        self.normal = [i for i in range(len(pieces)) if i not in others and i not in set(byte_ids.values()) and pieces[i]]
        if any(re.search(f"[^{META}]{META}", pieces[i]) for i in self.normal):
            raise ValueError("a piece spans words; texts can't be cut before blanks")
        self.longest = max((len(pieces[i]) for i in self.normal), default=1)

    @staticmethod
    def load(path: str) -> PieceTable:
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        proto = sentencepiece_model_pb2.ModelProto()
        proto.ParseFromString(sp.serialized_model_proto())
        n = sp.vocab_size()
        byte_ids = {int(sp.id_to_piece(i)[1:-1], 16): i for i in range(n) if sp.is_byte(i)}
        others = frozenset(i for i in range(n) if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))
        spec = proto.normalizer_spec
        plain = not spec.precompiled_charsmap and not spec.remove_extra_whitespaces
        kind = {1: UNIGRAM, 2: MERGE}[proto.trainer_spec.model_type]
        return PieceTable([sp.id_to_piece(i) for i in range(n)], [sp.get_score(i) for i in range(n)], kind, byte_ids, sp.unk_id(), spec.add_dummy_prefix, None if plain else sp.normalize, others)

    def normalised(self, text: str) -> str:
        if not text:
            return ""
        return self.normalise(text) if self.normalise else (META if self.dummy_prefix else "") + text.replace(" ", META)


class SuffixArray:
    """Suffixes of a text, sorted as deep as ``depth`` characters, and the ranges of those that begin with given strings.

    Characters are ranked by the text's own alphabet and packed into 64-bit keys, eight to a key for up to 254 of them.
    """

    def __init__(self, text: str, depth: int):
        codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
        self.alphabet = np.unique(codes)
        self.bits = next(b for b in (8, 16, 21) if len(self.alphabet) < (1 << b) - 1)
        self.a_key = 64 // self.bits
        rank = (np.searchsorted(self.alphabet, codes) + 1).astype(np.uint64)
        rank[codes == 0] = 0
        self.keys = self._pack(np.concatenate([rank, np.zeros(depth + self.a_key, np.uint64)]), len(codes), depth)
        self.order = np.lexsort(self.keys[::-1])
        self.sorted = [k[self.order] for k in self.keys]

    def _pack(self, rank: np.ndarray, n: int, depth: int) -> list[np.ndarray]:
        keys = []
        for first in range(0, depth, self.a_key):
            key = np.zeros(n, np.uint64)
            for k in range(self.a_key):
                key = (key << np.uint64(self.bits)) | rank[first + k : first + k + n]
            keys.append(key)
        return keys

    def _bound(self, values: np.ndarray, wanted: np.ndarray, low: np.ndarray, high: np.ndarray, after: bool) -> np.ndarray:
        """By binary search in [low, high): the first place not below (or, with ``after``, above) the wanted value."""
        low, high = low.copy(), high.copy()
        while (open_ := np.flatnonzero(low < high)).size:
            middle = (low[open_] + high[open_]) // 2
            seen = values[middle]
            right = seen <= wanted[open_] if after else seen < wanted[open_]
            low[open_[right]] = middle[right] + 1
            high[open_[~right]] = middle[~right]
        return low

    def ranges(self, pieces: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First and last place of the suffixes that begin with each piece (rows of codes, padded with zeros)."""
        n, depth = pieces.shape
        place = np.searchsorted(self.alphabet, pieces)
        known = self.alphabet[np.minimum(place, len(self.alphabet) - 1)] == pieces
        pad = np.arange(depth)[None] >= lengths[:, None]
        usable = (known | pad).all(axis=1)
        low, high = np.zeros(n, np.int64), np.where(usable, len(self.order), 0)
        rank = np.where(pad, 0, place + 1).astype(np.uint64)
        top = np.uint64((1 << self.bits) - 1)
        for j, values in enumerate(self.sorted):
            least, most = np.zeros(n, np.uint64), np.zeros(n, np.uint64)
            for k in range(j * self.a_key, (j + 1) * self.a_key):
                own = rank[:, k] if k < depth else np.zeros(n, np.uint64)
                free = pad[:, k] if k < depth else np.ones(n, bool)
                least = (least << np.uint64(self.bits)) | own
                most = (most << np.uint64(self.bits)) | np.where(free, top, own)
            low, high = self._bound(values, least, low, high, False), self._bound(values, most, low, high, True)
        return low, high


class PieceEncoder:
    """Encodes texts; new words are indexed together, ``chunk`` characters at a time."""

    def __init__(self, table: PieceTable, memo: int = 200_000, chunk: int = 250_000):
        self.table, self.memo, self.chunk = table, memo, chunk
        self.dtype = np.dtype("<u2" if len(table.pieces) <= 65536 else "<u4")
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        own = [table.pieces[i] for i in table.normal]
        self.ids, self.lengths = np.array(table.normal, np.int64), np.array([len(x) for x in own], np.int64)
        self.places = {x: i for x, i in zip(own, table.normal, strict=True)}
        self.codes = np.zeros((len(own), table.longest), "<u4")
        for i, x in enumerate(own):
            self.codes[i, : len(x)] = np.frombuffer(x.encode("utf-32-le"), "<u4")
        self.lone_feed = not any("\n" in x for x in own)  # then no piece crosses a line feed
        # order of scores; equal scores share a rank
        self.rank = np.zeros(len(table.pieces), np.int64)
        scores = np.array(table.scores)
        self.rank[self.ids] = np.unique(scores[self.ids], return_inverse=True)[1] + 1

    def edges(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All occurrences of all pieces in the words, joined by a separator: position, length and piece id, by position."""
        index = SuffixArray("\0".join(words) + "\0", self.table.longest)
        first, last = index.ranges(self.codes, self.lengths)
        n = np.maximum(last - first, 0)
        within = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        position = index.order[np.repeat(first, n) + within]
        length, piece = np.repeat(self.lengths, n), np.repeat(self.ids, n)
        by = np.argsort(position * (self.table.longest + 1) + length)
        return position[by], length[by], piece[by]

    def learn(self, words: set[str]) -> None:
        if len(self.young) > self.memo:
            self.old, self.young = self.young, {}
        chunk, size = [], 0
        single, held = [], 0  # hold the separator, are long, or need a best path
        for word in words.difference(self.young):
            if word in self.old:
                self.young[word] = self.old[word]
            elif "\0" in word or len(word) > 1000 or self.table.kind != MERGE:
                if not word:
                    self.young[word] = b""
                    continue
                single.append(word)
                held += len(word)
                if held > self.chunk:
                    self._relax_each(single)
                    single, held = [], 0
            elif word:
                chunk.append(word)
                size += len(word)
                if size > self.chunk:
                    self._relax_all(chunk)
                    chunk, size = [], 0
            else:
                self.young[word] = b""
        if chunk:
            self._relax_all(chunk)
        if single:
            self._relax_each(single)

    def _relax_all(self, words: list[str]) -> None:
        """Merge the symbols of all words at once: in each round every word applies its best edge, leftmost first."""
        longest = self.table.longest
        position, length, piece = self.edges(words)
        lengths = np.array([len(w) for w in words])
        starts = np.concatenate([[0], np.cumsum(lengths + 1)[:-1]])
        at = np.full((int(starts[-1] + lengths[-1]) + 1, longest + 1), -1, np.int32)  # piece id by position and length
        at[position, length] = piece
        word = np.repeat(np.arange(len(words)), lengths)
        begin = np.arange(len(word)) + word  # one separator behind each word
        end, live = begin + 1, np.arange(len(word))
        done: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        while len(live):
            b, e, w = begin[live], end[live], word[live]
            follows = np.append(w[1:] == w[:-1], False)
            reach = np.append(e[1:], 0) - b
            joined = np.where(follows & (reach <= longest), at[b, np.minimum(np.maximum(reach, 0), longest)], -1)
            score = np.where(joined >= 0, self.rank[joined], 0)
            heads = np.flatnonzero(np.append(True, w[1:] != w[:-1]))
            best = np.maximum.reduceat(score, heads)
            own = np.repeat(np.arange(len(heads)), np.diff(np.append(heads, len(w))))
            ended = best[own] == 0
            if ended.any():
                done.append((w[ended], b[ended], e[ended]))
            hit = np.flatnonzero((score == best[own]) & ~ended)
            left = hit[np.append(True, own[hit][1:] != own[hit][:-1])] if len(hit) else hit  # the leftmost of each word
            end[live[left]] = end[live[left + 1]]
            stay = ~ended
            stay[left + 1] = False
            live = live[stay]
        w, b, e = (np.concatenate(x) for x in zip(*done, strict=True))
        by = np.argsort(b, kind="stable")
        w, b, e = w[by], b[by], e[by]
        size = e - b
        ids = np.where(size <= longest, at[b, np.minimum(size, longest)], -1)
        bare = np.zeros(len(words), bool)
        bare[w[ids < 0]] = True
        raw, step = ids.astype(self.dtype).tobytes(), self.dtype.itemsize
        cut = (np.searchsorted(w, np.arange(len(words) + 1)) * step).tolist()
        self.young.update((word, raw[i:j]) for word, i, j in zip(words, cut, cut[1:], strict=False))
        if bare.any():  # characters that only byte pieces cover
            self._relax_each([words[i] for i in np.flatnonzero(bare)])

    def _relax_each(self, words: list[str]) -> None:
        """Words one by one, by the edges of all of them."""
        position, length, piece = self.edges(words)
        lengths = np.array([len(w) for w in words])
        starts = np.concatenate([[0], np.cumsum(lengths + 1)[:-1]])
        bounds = np.searchsorted(position, np.append(starts, starts[-1] + lengths[-1] + 1))
        for i, word in enumerate(words):
            own = slice(bounds[i], bounds[i + 1])
            first = position[own] - starts[i]
            last = first + length[own]
            within = zip(first.tolist(), last.tolist(), piece[own].tolist(), strict=True)
            self.young[word] = self._relax(word, {(a, b): k for a, b, k in within if b <= len(word)})  # a piece may hold the separator

    def _relax(self, word: str, known: dict[tuple[int, int], int]) -> bytes:
        """One word, by its edges."""
        path = self._merged(word, known) if self.table.kind == MERGE else self._best_path(word, known)
        ids: list[int] = []
        for a, b in path:
            if (i := known.get((a, b))) is not None:
                ids.append(i)
            elif self.table.byte_ids:
                ids += [self.table.byte_ids[x] for x in word[a:b].encode("utf-8", "surrogatepass")]
            else:
                ids.append(self.table.unknown)
        return np.array(ids, self.dtype).tobytes()

    def _merged(self, word: str, known: dict[tuple[int, int], int]) -> list[tuple[int, int]]:
        scores, bounds = self.table.scores, list(range(len(word) + 1))
        if len(bounds) <= 48:
            while True:
                best, at = None, 0
                for k in range(len(bounds) - 2):
                    i = known.get((bounds[k], bounds[k + 2]))
                    if i is not None and (best is None or scores[i] > best):
                        best, at = scores[i], k + 1
                if best is None:
                    return list(zip(bounds, bounds[1:], strict=False))
                del bounds[at]
        after, before = [*bounds[1:], None], [None, *bounds[:-1]]
        heap = [(-scores[i], a, a + 2) for a in bounds[:-2] if (i := known.get((a, a + 2))) is not None]
        heapify(heap)
        alive = [True] * len(bounds)
        while heap:
            _, a, c = heappop(heap)
            b = after[a] if alive[a] else None
            if b is None or b == bounds[-1] or after[b] != c:
                continue
            after[a], before[c], alive[b] = c, a, False
            if (p := before[a]) is not None and (i := known.get((p, c))) is not None:
                heappush(heap, (-scores[i], p, c))
            if (n := after[c]) is not None and (i := known.get((a, n))) is not None:
                heappush(heap, (-scores[i], a, n))
        kept = [x for x in bounds if alive[x]]
        return list(zip(kept, kept[1:], strict=False))

    def _best_path(self, word: str, known: dict[tuple[int, int], int]) -> list[tuple[int, int]]:
        lowest = min((self.table.scores[i] for i in self.table.normal), default=0.0) - 10.0  # an uncovered character
        out: dict[int, list[tuple[int, float]]] = {}
        for (a, b), i in known.items():
            out.setdefault(a, []).append((b, self.table.scores[i]))
        best, back = [0.0] + [-float("inf")] * len(word), [0] * (len(word) + 1)
        for a in range(len(word)):
            steps = out.get(a, [])
            if all(b != a + 1 for b, _ in steps):
                steps = [*steps, (a + 1, lowest)]
            for b, score in steps:
                if best[a] + score > best[b]:
                    best[b], back[b] = best[a] + score, a
        path, at = [], len(word)
        while at:
            path.append((back[at], at))
            at = back[at]
        return path[::-1]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian integers of ``dtype``."""
        cut = []
        for text in texts:
            plain = self.table.normalised(text)
            if META * 2 in plain or "\0" in plain:
                cut.append(WORD.findall(plain))
            else:
                lines = plain.replace("\n", "\0\n\0") if self.lone_feed else plain
                cut.append(lines.replace(META, "\0" + META).split("\0"))
        self.learn(set().union(*cut))
        get = self.young.__getitem__
        return [b"".join(map(get, words)) for words in cut]


class PieceDecoder:
    def __init__(self, table: PieceTable):
        self.table = table
        raw = {i: bytes([x]) for x, i in table.byte_ids.items()}
        gone = {i: b"" for i in table.others} | {table.unknown: " ⁇ ".encode()}
        self.bytes_of = [raw[i] if i in raw else gone[i] if i in gone else p.replace(META, " ").encode() for i, p in enumerate(table.pieces)]

    def decode(self, ids: np.ndarray) -> str:
        text = b"".join(map(self.bytes_of.__getitem__, ids.tolist())).decode("utf-8", "replace")
        return text[1:] if self.table.dummy_prefix and text.startswith(" ") else text


@lru_cache(maxsize=2)
def _encoder(path: str) -> PieceEncoder:
    return PieceEncoder(PieceTable.load(path))


@lru_cache(maxsize=2)
def _decoder(path: str) -> PieceDecoder:
    return PieceDecoder(PieceTable.load(path))


def encode_pieces(docs: DataFrame, model: str | None = None) -> DataFrame:
    """Columns doc_id, n_tokens, ids (binary, little-endian 32-bit), text_crc32 (of the text), for every row."""
    ship(docs.sparkSession)
    path = model or default_path("piece_bpe_32k.model")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _encoder(path)
        for batch in slices(batches, limit=2 << 20):
            texts = [x or "" for x in batch.column("text").to_pylist()]
            ids = [np.frombuffer(x, own.dtype).astype("<u4").tobytes() for x in own.encode(texts)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(ids, pa.binary()), pa.array([zlib.crc32(x.encode()) for x in texts], pa.int64())], ["doc_id", "n_tokens", "ids", "text_crc32"])

    return narrow(docs, doc_id="doc_id", text="text").mapInArrow(run, "doc_id long, n_tokens long, ids binary, text_crc32 long")


def decode_pieces(encoded: DataFrame, model: str | None = None) -> DataFrame:
    """Adds ``text``, decoded from ``ids``, to the columns of encode_pieces()."""
    ship(encoded.sparkSession)
    path = model or default_path("piece_bpe_32k.model")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _decoder(path)
        for batch in slices(batches, "ids"):
            text = [own.decode(np.frombuffer(x or b"", "<u4")) for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(text, pa.string())], [*batch.schema.names, "text"])

    columns = narrow(encoded, doc_id="doc_id", n_tokens="n_tokens", ids="ids", text_crc32="text_crc32")
    return columns.mapInArrow(run, "doc_id long, n_tokens long, ids binary, text_crc32 long, text string")
