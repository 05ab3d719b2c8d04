"""Token ids of whole texts by the tokenizers library, with a bounded memo of ids per word."""

from __future__ import annotations

import os
import re
import string
from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def default_path(name: str) -> str:
    from linkveil import _tokenizer_assets

    return _tokenizer_assets.path(name)


# Words of these letters are one piece for the splitters of both vocabularies, and have no other normal form.
LONG = 8 << 20  # bytes; longer texts are encoded in chunks
LETTERS = "A-Za-zÀ-ÖØ-öø-ÿ"


class WordEncoder:
    """Encodes texts word by word and joins the ids, which gives the ids of the whole text.

    ``mode='byte'`` (byte-level vocabularies that keep white space): a text is cut before a single blank and
    around a single line feed, each between two characters that aren't white space; the library's own
    splitting never looks across such a place. A text with any other white space goes to the library in
    long chunks cut at such blanks only. It is also cut between a letter and an ASCII sign, which the library always splits;
    apostrophes and the signs in special tokens' names are left out. ``mode='word'`` (vocabularies that drop white space and
    lower-case): cut at each blank and line feed; a comma or full stop between a letter and white space is a word of its own.
    New words of plain letters go straight to the library's model, all of a batch in one pass; any other word goes through all of its steps.
    The memo holds the ids of at most ``2 * memo`` words in two generations, and the words of one batch, so memory is bounded
    however many words there are. Ids come as little-endian unsigned integers of ``dtype``.
    """

    def __init__(self, path: str, mode: str, memo: int = 120_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()
        self.mode, self.limit = mode, memo
        self.dtype = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 65536 else "<u4")
        self.code = "H" if self.dtype.itemsize == 2 else "I"
        self.plain = re.compile(f"{' ?' if mode == 'byte' else ''}[{LETTERS}]+").fullmatch
        named = "'" + "".join(x.content for x in self.tokenizer.get_added_tokens_decoder().values())
        self.signs = re.escape("".join(x for x in string.punctuation if x not in named))
        self.marks = {x: self._ids(x) for x in (".", ",")}
        self.model = self.tokenizer.model
        self.memo: dict[str, bytes | None] = {}
        self.old: dict[str, bytes | None] = {}

    def _ids(self, text: str) -> bytes:
        return array(self.code, self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def _word(self, word: str) -> bytes | None:
        """Ids of one word that isn't plain; None if they depend on its neighbours."""
        if word[-1:] in self.marks and self.plain(word[:-1]):
            return (self.memo.get(word[:-1]) or self._plain([word[:-1]])[0]) + self.marks[word[-1]]
        return self._ids(word) if self.mode == "word" or _safe(word) else None

    def _plain(self, words: list[str]) -> list[bytes]:
        """Ids of words of plain letters: their byte-level forms are made in one string, only the model is asked for each."""
        joined = "\0".join(words)
        if self.mode == "word":
            joined = joined.lower()
        if joined.isascii():
            pieces = joined.replace(" ", BLANK).split("\0")
        else:
            pieces = joined.encode().decode("latin-1").translate(BYTE_CHARS).split(CUT)
        code, tokenize = self.code, self.model.tokenize
        return [array(code, [t.id for t in tokenize(piece)]).tobytes() for piece in pieces]

    def _learn(self, words: list[str]) -> None:
        """Puts words that aren't in the memo there; those of the older generation keep their ids."""
        memo, old, plain = self.memo, self.old.get, self.plain
        basic, accented = [], []
        for word in words:
            if (ids := old(word)) is not None:
                memo[word] = ids
            elif plain(word):
                (basic if word.isascii() else accented).append(word)
            else:
                memo[word] = self._word(word)
        for kind in (basic, accented):
            if kind:
                memo.update(zip(kind, self._plain(kind), strict=True))

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text; '' gives none."""
        flat, counts = self.encode_array(pa.array(texts, pa.string()))
        raw, ends = flat.tobytes(), np.cumsum(counts) * self.dtype.itemsize
        return [raw[a:b] for a, b in zip([0, *ends[:-1].tolist()], ends.tolist(), strict=True)] if texts else []

    def encode_array(self, texts: pa.Array, end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts in one array, and how many each has, with ``end_id`` behind each if it is given.

        Cutting, and finding the distinct words, is left to Arrow; only distinct words are looked up here.
        """
        if len(self.memo) > self.limit:
            self.memo, self.old = {}, self.memo
        texts = pc.fill_null(texts, "")
        # texts that aren't cut into words: very long ones, those with a special token's name (which must not be lower-cased),
        # and those that hold "\0", which marks the cuts
        name = "<|" if self.mode == "word" else "\0"
        whole = pc.or_(pc.match_substring(texts, name), pc.greater(pc.binary_length(texts), LONG)).to_numpy(zero_copy_only=False)
        short = pc.if_else(pa.array(whole), "", texts) if whole.any() else texts
        if self.mode == "word":
            plain = pc.replace_substring(pc.ascii_lower(short), "\n", " ")
            cut = pc.split_pattern(pc.replace_substring_regex(plain, "([a-z])([.,])( |$)", r"\1 \2\3"), " ")
        else:
            plain = pc.replace_substring_regex(short, f"([{LETTERS}])([{self.signs}])", "\\1\0\\2") if self.signs else short
            cut = pc.split_pattern(pc.replace_substring(pc.replace_substring(plain, " ", "\0 "), "\n", "\0\n\0"), "\0")
        bounds = cut.offsets.to_numpy() - cut.offsets[0].as_py()
        coded = cut.flatten().dictionary_encode()
        words, memo = coded.dictionary.to_numpy(zero_copy_only=False).tolist(), self.memo
        self._learn([word for word in words if word not in memo])
        known = list(map(memo.__getitem__, words))
        if self.mode == "byte" and None in known:
            unsafe = np.array([x is None for x in known])[coded.indices.to_numpy()]
            whole = whole | (np.add.reduceat(np.append(unsafe, False), bounds[:-1]) * (np.diff(bounds) > 0) > 0)
            known = [x or b"" for x in known]
        size = self.dtype.itemsize
        values = np.frombuffer(b"".join(known), self.dtype)
        lengths = np.fromiter(map(len, known), np.int64, len(known)) // size
        index = coded.indices.to_numpy().astype(np.int64)
        if end_id is not None:
            values = np.append(values, self.dtype.type(end_id))
            lengths = np.append(lengths, 1)
            index = np.insert(index, bounds[1:], len(known))
            bounds = bounds + np.arange(len(bounds))
        starts = np.cumsum(lengths) - lengths
        n = lengths[index]
        upto = np.concatenate([[0], np.cumsum(n)])
        flat = values[np.repeat(starts[index] - upto[:-1], n) + np.arange(upto[-1])] if len(index) else values[:0]
        counts = np.diff(upto[bounds])
        if whole.any():
            tail = b"" if end_id is None else np.array([end_id], self.dtype).tobytes()
            parts = np.split(flat, np.cumsum(counts)[:-1])
            for i in np.flatnonzero(whole).tolist():
                parts[i] = np.frombuffer(self._long(texts[i].as_py()) + tail, self.dtype)
            flat, counts = np.concatenate(parts), np.array([len(x) for x in parts])
        return flat, counts

    def _long(self, text: str, step: int = 20_000) -> bytes:
        """Whole text by the library, in chunks of about ``step`` characters cut at safe blanks."""
        out, first, at = [], 0, step
        while (at := text.find(" ", at)) >= 0:
            if at + 1 < len(text) and not text[at - 1].isspace() and not text[at + 1].isspace():
                out.append(self._ids(text[first:at]))
                first, at = at, at + step
            else:
                at += 1
        return b"".join([*out, self._ids(text[first:])])


def _byte_chars() -> dict[int, int]:
    """The byte-level alphabet: printable bytes stand for themselves, the others for code points from 256 on."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in set(printable)]
    return {b: b for b in printable} | {b: 256 + i for i, b in enumerate(others)}


BYTE_CHARS = _byte_chars()
BLANK, CUT = chr(BYTE_CHARS[32]), chr(BYTE_CHARS[0])


def _safe(word: str) -> bool:
    """Whether ids of ``word`` don't depend on its neighbours: no white space at the ends but one leading blank."""
    core = word[1:] if word[:1] == " " else word
    return word == "\n" or bool(core) and not core[0].isspace() and not core[-1].isspace()


@lru_cache(maxsize=4)
def encoder(path: str, mode: str) -> WordEncoder:
    """One per Python worker."""
    return WordEncoder(path, mode)
