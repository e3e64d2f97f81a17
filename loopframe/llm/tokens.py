"""Token ids of whole texts by a byte-level BPE vocabulary, fast enough for a corpus.

The vocabulary's pattern never lets a token cross the gap before a space that a
non-space follows: every alternative that may start with a space takes it as
its first character.  Texts are therefore cut at such spaces, and the ids of
each distinct cut are looked up in a bounded cache; a tokenizer sees only cuts
that the cache has not met.  The vocabulary file is read with ``tokenizers``,
and the same vocabulary is given to ``tiktoken``, which encodes a short cut in
a fifth of the time; the two are compared on a probe text when an encoder is made,
and on any difference ``tokenizers`` encodes all cuts.  A line feed between two non-spaces is a
token of its own, so lines are cut too.  Texts with other runs of white space go
through a general cut at the same gaps.
"""

from __future__ import annotations

import json
import re
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_GAP = re.compile(r"(?= \S)")
_RUNS = r"  | \n|\n |\n\n|^[\n ]|[\n ]$"


#: Fixed value: the public pattern of byte-level BPE vocabularies of this kind.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
_PROBE = "It's 1,024 über-naïve \n\tdon't  世界 🙂 '' <|endoftext|> x_y zzzqqq\u00a0\r\n end "


def _printable_bytes() -> dict[str, int]:
    """The letters that stand for bytes in such a file: printable Latin-1 for itself, the others from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


class Encoder:
    """``encoder(text)`` and ``encoder.batch(texts)`` give ids as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str, cache: int = 100_000):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.model.encode_special_tokens = True  # their strings in a text are ordinary text
        self.quick = self._quick()
        if self.quick:
            self.model = None  # not needed any more
        self.cuts, self.limit = {}, cache

    def _quick(self):
        import tiktoken

        letters = _printable_bytes()
        described = json.loads(self.model.to_str())
        special = {x["content"] for x in described.get("added_tokens", [])}
        words = {w: k for w, k in described["model"]["vocab"].items() if w not in special}
        if not all(c in letters for w in words for c in w):
            return None
        ranks = {bytes(letters[c] for c in w): k for w, k in words.items()}
        made = tiktoken.Encoding("quick", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        same = made.encode_ordinary(_PROBE) == self.model.encode(_PROBE, add_special_tokens=False).ids
        return made.encode_ordinary if same else None

    def _ids(self, text: str) -> list[int]:
        return self.quick(text) if self.quick else self.model.encode(text, add_special_tokens=False).ids

    def _cached(self, key: str, cut: str) -> list[int]:
        ids = self.cuts.get(key)
        if ids is None:
            ids = self._ids(cut)
            if len(self.cuts) < self.limit and len(key) < 64:
                self.cuts[key] = ids
        return ids

    def __call__(self, text: str) -> bytes:
        """The general cut: before every space that a non-space follows."""
        cuts = [self._cached(" " + cut, cut) for cut in _GAP.split(text)]
        return np.fromiter(chain.from_iterable(cuts), dtype="<u4").tobytes()

    def _word(self, word: str) -> list[int] | None:
        """Ids of a part between spaces; one that begins a line carries its line feed. None: not safe by itself."""
        ids = self.cuts.get(word)
        if ids is not None:
            return ids
        if not word:
            return []
        cut = word[1:] if word[0] == "\n" else word
        if cut and (cut[0].isspace() or cut[-1].isspace()) or not cut and word[0] != "\n":
            return None
        return self._cached(word, word if word[0] == "\n" else " " + word)

    def batches(self, texts: pa.Array, most: int = 2 << 20):
        """Ids of each text, a few MB of texts at a time."""
        ends = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False))
        at = 0
        while at < len(texts):
            upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, side="right")))
            yield from self.batch(texts.slice(at, upto - at))
            at = upto

    def batch(self, texts: pa.Array) -> list[bytes]:
        """Ids of each text; the distinct parts of all texts are looked up once."""
        odd = pc.match_substring_regex(texts, _RUNS).to_numpy(zero_copy_only=False).astype(bool)
        plain = pc.if_else(pa.array(odd), "", texts)
        marked = pc.replace_substring(pc.binary_join_element_wise("\n", plain, ""), "\n", " \n")
        parts = pc.split_pattern(marked, " ")
        bounds = parts.offsets.to_numpy()
        coded = parts.flatten().dictionary_encode()
        which, made = coded.indices.to_numpy(), [self._word(w) for w in coded.dictionary.to_pylist()]
        unsafe = np.fromiter((m is None for m in made), dtype=bool, count=len(made))
        made = [m or () for m in made] if unsafe.any() else made
        lengths = np.fromiter(map(len, made), dtype=np.int32, count=len(made))
        pool = np.fromiter(chain.from_iterable(made), dtype="<u4")
        starts = (np.cumsum(lengths) - lengths).astype(np.int32)
        taken = lengths[which]
        ends = np.concatenate(([0], np.cumsum(taken))).astype(np.int64)
        at = np.repeat((starts[which] - ends[:-1]).astype(np.int32), taken)
        at += np.arange(ends[-1], dtype=np.int32)
        ids = pool[at]
        if unsafe.any():
            bad = np.concatenate(([0], np.cumsum(unsafe[which])))[bounds]
            odd |= np.diff(bad) > 0
        out, cuts = [], ends[bounds]
        for k in range(len(texts)):
            out.append(self(texts[k].as_py()) if odd[k] else ids[cuts[k] + 1 : cuts[k + 1]].tobytes())  # less the added line feed
        return out


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    """One encoder for each Python worker and vocabulary file."""
    return Encoder(path)


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    """Where a public vocabulary file lies on this machine."""
    from loopframe import _tokenizer_assets

    return _tokenizer_assets.path(name)
