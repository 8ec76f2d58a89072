"""Token ids of whole texts, as bytes of little-endian unsigned integers.

The vocabulary's pre-tokens never reach across a space or a line end that stands between other characters than white
space, so such a text is the sum of its space-led words and line starts, and of the marks after them. Each distinct one goes
through the tokenizer once per worker, many in one call, and is remembered in a table of bounded size; the words of a slice
of texts are cut, counted and joined again as Arrow arrays, so only its distinct words become Python objects. Texts with other runs of white space, or with
the characters of one of the vocabulary's added tokens, go through the tokenizer whole: the ids are those of its plain call
without special tokens added, which reads such characters as the added token.
"""

from __future__ import annotations

import os
from itertools import islice, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

END_ID = 0
REMEMBERED = 450_000
#: Words that stay for the worker's next task: those it met first, the common ones.
CARRIED = 250_000
#: Bytes of text that callers hand over at once.
SLICE = 1 << 21
#: Words per call: one string that the tokenizer cuts at line ends.
JOINED = 100
#: Marks that a word may end with; the vocabulary cuts before them.
MARKS = ".,!?:;$%&*#"
#: White space that has to be seen in its surroundings: all but single spaces and line ends between other characters.
_OTHER_SPACE = "".join(f"\\x{{{i:x}}}" for i in range(0x3001) if chr(i).isspace() and chr(i) not in " \n")
_ODD = rf"\A[ \n]|[ \n][ \n]|[ \n]\z|[{_OTHER_SPACE}]"


def _byte_letters() -> dict[int, str]:
    """The letter by which a byte-level vocabulary writes each byte."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    return dict.fromkeys(shown) | {b: chr(0x100 + i) for i, b in enumerate(b for b in range(0x100) if b not in shown)}


_LETTERS = {b: chr(b) if letter is None else letter for b, letter in _byte_letters().items()}
_SPACE = _LETTERS[0x20]


def _values(strings: pa.Array) -> list[str]:
    """``to_pylist`` without a scalar object for each value."""
    return strings.to_numpy(zero_copy_only=False).tolist()


def default_vocabulary() -> str:
    from areasearch import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class _Rows:
    """Byte strings one after another in one growing buffer; ``take`` joins any of them without an object for each."""

    def __init__(self) -> None:
        self.n, self.ends, self.data = 0, np.zeros(1 << 10, dtype=np.int64), np.zeros(1 << 12, dtype=np.uint8)

    def add(self, data: np.ndarray, sizes: np.ndarray) -> int:
        """Append strings of ``sizes`` bytes and return the number of the first."""
        first, at = self.n, int(self.ends[self.n])
        self.n += len(sizes)
        if self.n >= len(self.ends):
            self.ends = np.r_[self.ends[: first + 1], np.zeros(2 * self.n - first, dtype=np.int64)]
        if at + len(data) > len(self.data):
            self.data = np.r_[self.data[:at], np.zeros(at + 2 * len(data), dtype=np.uint8)]
        np.cumsum(sizes, out=self.ends[first + 1 : self.n + 1])
        self.ends[first + 1 : self.n + 1] += at
        self.data[at : at + len(data)] = data
        return first

    def take(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The bytes of ``rows`` in that order, and where each begins and the last ends."""
        own = pa.LargeBinaryArray.from_buffers(pa.large_binary(), self.n, [None, pa.py_buffer(self.ends), pa.py_buffer(self.data)])
        _, ends, data = own.take(pa.array(rows)).buffers()
        ends = np.frombuffer(ends, dtype=np.int64, count=len(rows) + 1)
        return np.frombuffer(data, dtype=np.uint8, count=int(ends[-1])) if data else np.zeros(0, dtype=np.uint8), ends


class Encoder:
    """Texts to ids, four bytes each."""

    def __init__(self, vocabulary: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(vocabulary)
        self.by_line, self.letters = Tokenizer(self.tokenizer.model), Tokenizer(self.tokenizer.model)
        self.by_line.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.Split("\n", "isolated"), self.tokenizer.pre_tokenizer])
        self.letters.pre_tokenizer = pre_tokenizers.Split(_SPACE, "merged_with_next")
        self.tokenizer.model._resize_cache(0)  # words are remembered here
        self.added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        (self.line_id,) = self.tokenizer.encode("\n", add_special_tokens=False).ids
        named = self.letters.get_vocab()
        self.leads = np.zeros(max(named.values()) + 1, dtype=bool)
        self.leads[[i for name, i in named.items() if name.startswith(_SPACE)]] = True
        self.end = END_ID.to_bytes(4, "little")
        self.rows = _Rows()
        self.end_row, self.no_row = self._add([self.end]), self._add([b""])
        self.known: dict[str, int] = {}  # words to their rows, in the order of the rows
        self.marks: dict[str, int] = {}

    def trim(self, carried: int = CARRIED) -> None:
        """Let go of all but the common words, as a worker may do other things next."""
        if len(self.known) > carried:
            self.known = dict(islice(self.known.items(), carried))
            self.rows.n = next(reversed(self.known.values()), self.no_row) + 1
            self.marks = {marks: row for marks, row in self.marks.items() if row < self.rows.n}

    def _add(self, strings: list[bytes]) -> int:
        return self.rows.add(np.frombuffer(b"".join(strings), dtype=np.uint8), np.fromiter(map(len, strings), dtype=np.int64, count=len(strings)))

    def _whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, dtype="<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _ids(self, tokenizer, calls: list[str]) -> np.ndarray:
        return np.array([i for e in tokenizer.encode_batch_fast(calls, add_special_tokens=False) for i in e.ids], dtype="<u4")

    def _keep(self, words: list[str], ids: np.ndarray, sizes: np.ndarray) -> None:
        first = self.rows.add(ids.view(np.uint8), sizes * 4)
        self.known.update(zip(words, range(first, self.rows.n)))

    def _ask(self, words: list[str]) -> None:
        """Ids of words with the space before them, or of a line end and the word that follows, many in one call."""
        led = np.fromiter((w[0] == "\n" for w in words), dtype=np.int64, count=len(words))
        given = [w if w[0] == "\n" else " " + w for w in words]
        ids = self._ids(self.by_line, ["\n".join(given[i : i + JOINED]) + "\n" for i in range(0, len(given), JOINED)])
        lines = np.flatnonzero(ids == self.line_id)
        if len(lines) != len(words) + int(led.sum()):
            raise ValueError("the vocabulary joins line ends with other characters")
        ends = lines[np.cumsum(led + 1) - 1]
        self._keep(words, np.delete(ids, ends), np.diff(ends, prepend=-1) - 1)

    def _ask_letters(self, words: list[str]) -> None:
        """Ids of words of letters alone, each with the space before it as one pre-token, many in one call.

        The words are given as the vocabulary writes their bytes; only the first id of each begins with a space.
        """
        ids = self._ids(self.letters, [f" {' '.join(words[i : i + JOINED])}".encode().decode("latin-1").translate(_LETTERS) for i in range(0, len(words), JOINED)])
        starts = np.flatnonzero(self.leads[ids])
        if len(starts) != len(words):
            raise ValueError("the vocabulary joins spaces with the characters before them")
        self._keep(words, ids, np.diff(starts, append=len(ids)))

    def _found(self, words: list[str]) -> np.ndarray:
        """Rows of distinct words: each with the space before it, or a line end and the word that follows."""
        rows = np.fromiter(map(self.known.get, words, repeat(-1)), dtype=np.int64, count=len(words))
        holes = np.flatnonzero(rows < 0)
        if len(holes):
            new = [words[i] for i in holes.tolist()]
            self._ask_letters([w for w in new if w.isalpha()])
            self._ask([w for w in new if not w.isalpha()])
            rows[holes] = np.fromiter(map(self.known.__getitem__, new), dtype=np.int64, count=len(new))
        return rows

    def _found_marks(self, marks: list[str]) -> np.ndarray:
        new = list(set(marks) - self.marks.keys())
        first = self._add(self._whole(new))
        self.marks.update(zip(new, range(first, self.rows.n)))
        return np.fromiter(map(self.marks.__getitem__, marks), dtype=np.int64, count=len(marks))

    def encode(self, texts: list[str | None] | pa.Array) -> list[bytes]:
        """Ids of each text and the end id; null counts as empty. The table is trimmed rather than grown past its bound."""
        column = pc.fill_null(pa.array(texts, pa.string()) if isinstance(texts, list) else texts, "").cast(pa.large_string())
        out: list[bytes] = [self.end] * len(column)
        seen_whole = pc.match_substring_regex(column, _ODD)
        for added in self.added:
            seen_whole = pc.or_(seen_whole, pc.match_substring(column, added))
        whole = seen_whole.to_numpy(zero_copy_only=False)
        odd, plain = np.flatnonzero(whole), np.flatnonzero(~whole & (pc.binary_length(column).to_numpy() > 0))
        if len(self.known) > REMEMBERED:
            self.trim()
        if len(plain):
            for i, ids in zip(plain.tolist(), self._by_words(column.take(pa.array(plain)))):
                out[i] = ids
        for i, ids in zip(odd.tolist(), self._whole(_values(column.take(pa.array(odd))))):
            out[i] = ids + self.end
        return out

    def _by_words(self, texts: pa.Array) -> list[bytes]:
        """Ids of texts that are the sum of their words, and the end id: each distinct word of ``texts`` is looked up once."""
        split = pc.split_pattern(pc.replace_substring(texts, "\n", " \n"), " ")
        starts = split.offsets.to_numpy().astype(np.int64)
        coded = split.values.dictionary_encode()
        # a word that ends with marks is the word without them and the marks
        full, bare = coded.dictionary, pc.utf8_rtrim(coded.dictionary, MARKS)
        sizes, last = pc.utf8_length(bare), pc.utf8_slice_codeunits(bare, -1)
        ended = pc.and_(pc.utf8_is_alpha(last), pc.and_(pc.greater(sizes, 1), pc.less(pc.binary_length(bare), pc.binary_length(full))))
        words = pc.if_else(ended, bare, full).dictionary_encode()
        rows = np.full((len(full), 2), self.no_row, dtype=np.int64)
        rows[:, 0] = self._found(_values(words.dictionary))[words.indices.to_numpy()]
        marks = [w[n:] for w, n in zip(_values(full.filter(ended)), sizes.filter(ended).to_numpy().tolist())]
        rows[ended.to_numpy(zero_copy_only=False), 1] = self._found_marks(marks)
        at = rows[coded.indices.to_numpy()]
        heads = _values(split.values.take(pa.array(starts[:-1])))  # no space stands before a text's first word
        kept = self.rows.n
        at[starts[:-1], 0] = np.arange(len(heads)) + self._add(self._whole(heads))
        at[starts[:-1], 1] = self.no_row
        data, ends = self.rows.take(np.insert(at.reshape(-1), starts[1:] * 2, self.end_row))
        self.rows.n = kept
        raw, bounds = memoryview(data), ends[starts * 2 + np.arange(len(starts))].tolist()
        return [raw[a:b].tobytes() for a, b in zip(bounds, bounds[1:])]


_ENCODERS: dict[str, Encoder] = {}


def encoder(vocabulary: str) -> Encoder:
    """The worker's encoder, made once."""
    if vocabulary not in _ENCODERS:
        _ENCODERS[vocabulary] = Encoder(vocabulary)
    return _ENCODERS[vocabulary]
