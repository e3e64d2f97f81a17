"""Sparse indicator features of whole texts, made a few MB at a time.

Words are parts between white space.  What can be said of a word by itself (the
word, its beginnings, its shape) is computed once per distinct word of a batch
and fetched by index; n-grams of shapes are computed on index arrays.  Feature
names are hashed to ``SIZE`` columns by CRC-32, the same on every machine.
"""

from __future__ import annotations

from itertools import chain
from zlib import crc32

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SIZE = 1 << 18


def slices(texts: pa.Array, most: int = 4 << 20):
    """(from, to) ranges of about ``most`` bytes of text each; one text is never divided."""
    ends, at = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False)), 0
    while at < len(texts):
        upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, side="right")))
        yield at, upto
        at = upto


def shape(word: str) -> str:
    """Case and kind of a word and what it ends with: ``A!!``, ``T.``, ``a``, ``|``."""
    end = len(word)
    while end and not word[end - 1].isalnum():
        end -= 1
    core, tail = word[:end], word[end:][:3]
    if not core:
        return tail
    kind = "1" if core.isdigit() else "A" if len(core) > 1 and core.isupper() else "T" if core[0].isupper() else "a" if core.isalpha() else "x"
    return kind + tail


def word_parts(word: str, starts: tuple[int, ...]) -> list[int]:
    """Columns of a word: itself, its beginnings of the given lengths, its shape."""
    low = word.lower().strip(".,;:!?#*%&$\"'()")
    parts = [crc32(b"w" + low.encode()) % SIZE, crc32(b"s" + shape(word).encode()) % SIZE]
    parts += [crc32(b"p" + low[:n].encode()) % SIZE for n in starts if len(low) > n]
    return parts


def indicators(texts: pa.Array, *, starts: tuple[int, ...] = (), shape_grams: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(bounds, columns): text ``k`` has the distinct columns ``columns[bounds[k]:bounds[k + 1]]``."""
    count = len(texts)
    split = pc.utf8_split_whitespace(texts)
    bounds = split.offsets.to_numpy().astype(np.int64) - split.offsets[0].as_py()
    coded = split.flatten().dictionary_encode()
    which, words = coded.indices.to_numpy(), coded.dictionary.to_pylist()
    doc = np.repeat(np.arange(count, dtype=np.int64), np.diff(bounds))
    made = [word_parts(w, starts) for w in words]
    lengths = np.fromiter(map(len, made), dtype=np.int64, count=len(made))
    pool = np.fromiter(chain.from_iterable(made), dtype=np.int64)
    first = np.cumsum(lengths) - lengths
    pairs = np.unique(doc * max(len(words), 1) + which)
    of_doc, of_word = pairs // max(len(words), 1), pairs % max(len(words), 1)
    taken = lengths[of_word]
    ends = np.cumsum(taken)
    columns = pool[np.repeat(first[of_word] - (ends - taken), taken) + np.arange(ends[-1] if len(ends) else 0)]
    keys = [np.repeat(of_doc, taken) * SIZE + columns]
    if shape_grams:
        shapes = np.fromiter((crc32(shape(w).encode()) for w in words), dtype=np.uint64, count=len(words))[which]
        same = np.zeros(len(which), dtype=bool)
        same[1:] = (which[1:] == which[:-1]) & (doc[1:] == doc[:-1])
        gram = np.where(same, np.uint64(7), shapes)  # a repeated word has a shape of its own
        run, alone = gram, gram
        keys.append(doc * SIZE + (alone * np.uint64(2654435761) % np.uint64(SIZE)).astype(np.int64))
        for n in range(2, shape_grams + 1):
            run = run[:-1] * np.uint64(11400714819323198485) + alone[n - 1 :]
            inside = doc[n - 1 :] == doc[: len(doc) - n + 1]
            hashed = ((run >> np.uint64(20)) % np.uint64(SIZE)).astype(np.int64)
            keys.append((doc[n - 1 :] * SIZE + hashed)[inside])
    keys = np.unique(np.concatenate(keys))
    return np.searchsorted(keys, np.arange(count + 1, dtype=np.int64) * SIZE), (keys % SIZE).astype(np.int32)


def matrix(texts: pa.Array, **how) -> tuple[np.ndarray, np.ndarray]:
    """:func:`indicators` over any number of texts."""
    bounds, columns, base = [np.zeros(1, dtype=np.int64)], [], 0
    for lo, hi in slices(texts):
        b, c = indicators(texts.slice(lo, hi - lo), **how)
        bounds.append(b[1:] + base)
        columns.append(c)
        base += len(c)
    return np.concatenate(bounds), np.concatenate(columns) if columns else np.zeros(0, dtype=np.int32)


def sums(bounds: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Sum of ``values`` of each text."""
    total = np.concatenate(([0.0], np.cumsum(values, dtype=np.float64)))
    return total[bounds[1:]] - total[bounds[:-1]]
