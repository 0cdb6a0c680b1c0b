"""Byte-level BPE over whole batches: distinct pre-tokens go to the tokenizers library once."""

from __future__ import annotations

import functools
import os
import re

import numpy as np

from . import pretokens
from .slices import SliceCoder

#: Pre-tokens that a worker remembers in each of two generations.
MOST_REMEMBERED = 250_000
VOCABULARY = "byte_bpe_50k.json"


@functools.cache
def byte_letters() -> dict[int, str]:
    """The printable letter by which byte-level vocabularies write each byte."""
    shown = [b for b in range(256) if chr(b).isprintable() and chr(b) not in " \xa0\xad"]
    others = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(others)}


class BatchEncoder:
    """Encodes texts as the library does, with ids of equal pre-tokens looked up.

    Special strings are pre-tokens of their own. With a tokenizer that is not plain byte-level BPE a text
    is one pre-token, which the library encodes whole.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        self.tokenizer = Tokenizer.from_file(path)
        added = self.tokenizer.get_added_tokens_decoder().values()
        before = self.tokenizer.pre_tokenizer
        self.plain = self.tokenizer.normalizer is None and isinstance(before, ByteLevel) and before.use_regex and not before.add_prefix_space
        self.plain = self.plain and not any(t.lstrip or t.rstrip or t.single_word for t in added)
        names = sorted((t.content for t in added), key=len, reverse=True)
        self.marks = re.compile("|".join(map(re.escape, names))) if names else None
        self.longest_mark = max(map(len, names), default=0)
        self.coder = SliceCoder(self._ids, MOST_REMEMBERED)

    def _ids(self, pieces: list[bytes]) -> list[list[int]]:
        """Ids of each piece from the library: plain pieces by its merge model, others by all of it."""
        if not self.plain:
            return [e.ids for e in self.tokenizer.encode_batch([p.decode() for p in pieces], add_special_tokens=False)]
        special, tokenize, letters = self.tokenizer.token_to_id, self.tokenizer.model.tokenize, byte_letters()
        marked, out = self.marks, []
        for piece in pieces:
            if marked is not None and marked.fullmatch(text := piece.decode()):
                out.append([special(text)])
            else:
                out.append([t.id for t in tokenize(piece.decode("latin-1").translate(letters))])
        return out

    def slow_split(self, text: str) -> list[str]:
        """Pieces of a text without special strings, by the library's own splitting."""
        return [text[a:b] for _, (a, b) in self.tokenizer.pre_tokenizer.pre_tokenize_str(text)]

    def cut(self, texts: list[str]):
        """Yields the texts, in order, cut into pre-tokens."""
        if self.plain:
            return pretokens.cut_batch(texts, self.slow_split, marks=self.marks)
        return (pretokens.of_pieces([text] if text else []) for text in texts)

    def codes(self, cut: pretokens.Cut) -> np.ndarray:
        """Codes of the pre-tokens of a cut; they hold until the next call."""
        codes = self.coder.codes(cut.data, cut.bounds)
        return codes if cut.kept is None else codes[cut.kept]

    def encode(self, texts: list[str]):
        """Yields (number of texts, their ids end to end, ids per text), in order."""
        for cut in self.cut(texts):
            codes = self.codes(cut)
            ends = np.concatenate([[0], np.cumsum(self.coder.sizes(codes))])
            bounds = ends[np.concatenate([[0], np.cumsum(cut.counts)])]
            yield cut.n_texts, self.coder.ids(codes), np.diff(bounds)


@functools.cache
def encoder(path: str | None = None) -> BatchEncoder:
    """One encoder per worker process. By default the public vocabulary installed there."""
    if path is None:
        from pathviews import _tokenizer_assets

        path = _tokenizer_assets.path(VOCABULARY)
    return BatchEncoder(path)
