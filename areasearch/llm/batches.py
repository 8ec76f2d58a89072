"""Arrow batches of texts in bounded pieces, and words as keyed hashes of their bytes."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

PIECE = 1 << 18


def slices(batches, column: str = "text", limit: int = PIECE) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that each has at most ``limit`` bytes of text, or one row."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(column))), 0).to_numpy()
        start, held = 0, 0
        for i, size in enumerate(sizes.tolist()):
            if held and held + size > limit:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += size
        yield batch.slice(start)


def gathered(batches, limit: int) -> Iterator[pa.RecordBatch]:
    """Arrow batches in their order, small ones put together while they have at most ``limit`` bytes."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        if held and size + batch.nbytes > limit:
            yield pa.concat_batches(held)
            held, size = [], 0
        held.append(batch)
        size += batch.nbytes
    if held:
        yield pa.concat_batches(held)


#: Key of the word hash, and words that a worker remembers: those it met first, the common ones.
KEY = b"areasearch words"
REMEMBERED = 100_000


class _Known(dict):
    """Words to the keyed 64-bit hash of their bytes."""

    def __missing__(self, word: bytes) -> int:
        value = int.from_bytes(hashlib.blake2b(word, digest_size=8, key=KEY).digest(), "little")
        if len(self) < REMEMBERED:
            self[word] = value
        return value


_KNOWN = _Known()


def scrambled(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads them evenly (in place)."""
    x ^= x >> np.uint64(31)
    x *= np.uint64(0x7FB5D329728EA185)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x81DADEF4BC2DD44D)
    x ^= x >> np.uint64(33)
    return x


def split_words(text: bytes) -> list[bytes]:
    """A-Z lower-cased runs of bytes other than 0x20 and 0x09-0x0D, in order."""
    return text.lower().split()


def hashed(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(_KNOWN.__getitem__, words), dtype=np.uint64, count=len(words))


def words_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of ``texts`` in order, and the number of words of each text."""
    split = [split_words(t) for t in texts]
    return hashed(list(chain.from_iterable(split))), np.array([len(w) for w in split], dtype=np.int64)


def grams(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of the ``k`` words that start at each word; the last k-1 entries wrap and mean nothing."""
    out = np.zeros(len(hashes), dtype=np.uint64)
    for i in range(k):
        out += np.roll(hashes, -i) * np.uint64(pow(0xD6E8FEB86659FD93, i + 1, 1 << 64))
    return scrambled(out)


def texts_of(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    """Texts as UTF-8; null counts as empty."""
    array = batch.column(batch.schema.get_field_index(column)).cast(pa.binary())
    return [b"" if t is None else t for t in array.to_pylist()]
