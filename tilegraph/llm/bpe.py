"""Bulk byte-level BPE ids of whole texts, with a bounded memory of word forms.

A text is cut into an optional space plus a run of non-spaces, and runs of white
space; no merge of the vocabulary crosses these cuts. New forms of a batch are
encoded together in one call, known ones come from a table, so the cost of the
merge loop follows the distinct forms rather than the text. Texts with an added
token of the vocabulary file in them go to the `tokenizers` object instead, if
asked for.
"""

from __future__ import annotations

import base64
import json
import re
from functools import lru_cache

import numpy as np

_CUT = re.compile(r" ?\S+|\s+(?!\S)|\s+")
#: Characters that one regular-expression library counts as white space and the other does not.
_UNSURE = re.compile("[\x1c-\x1f]")
_MOST_FORMS = 1_000_000


class _Numbered(dict):
    """Gives each new form the next number and lists it in ``new``."""

    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, form: str) -> int:
        self[form] = n = len(self)
        self.new.append(form)
        return n


class ByteBPE:
    def __init__(self, ranks_path: str, pattern: str, full_path: str | None = None):
        import tiktoken

        self.full_path, self.full, self.added = full_path, None, None
        if full_path is not None:
            with open(full_path, encoding="utf-8") as f:
                self.added = re.compile("|".join(re.escape(t["content"]) for t in json.load(f)["added_tokens"]) or "(?!)")

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.model = tiktoken.Encoding("bulk", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.line = ranks[b"\n"]
        self._clear()

    def _clear(self):
        self.at = _Numbered()
        self.ids = np.zeros(1 << 20, np.uint32)
        self.ends = np.zeros(1 << 17, np.int64)
        self.n, self.used = 0, 0

    def _add(self, ids: np.ndarray, lengths: np.ndarray):
        while self.n + len(lengths) + 1 >= len(self.ends):
            self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
        while self.used + len(ids) >= len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.ids[self.used : self.used + len(ids)] = ids
        self.ends[self.n + 1 : self.n + 1 + len(lengths)] = self.used + np.cumsum(lengths)
        self.n += len(lengths)
        self.used += len(ids)

    def _learn(self):
        """Encode the new forms: those without white space of their own in one call, joined by lines."""
        forms, self.at.new = self.at.new, []
        parts: list = [None] * len(forms)
        plain = [i for i, f in enumerate(forms) if not f.isspace()]
        lines = np.array(self.model.encode_ordinary("\n".join(forms[i] for i in plain)) if plain else [], np.uint32)
        cuts = np.flatnonzero(lines == self.line)
        if len(cuts) == len(plain) - 1:
            for i, a, b in zip(plain, np.r_[0, cuts + 1].tolist(), np.r_[cuts, len(lines)].tolist(), strict=True):
                parts[i] = lines[a:b]
        for i, part in enumerate(parts):
            if part is None:
                parts[i] = np.array(self.model.encode_ordinary(forms[i]), np.uint32)
        if parts:
            self._add(np.concatenate(parts), np.fromiter(map(len, parts), np.int64, len(parts)))

    def _full(self, text: str) -> np.ndarray:
        if self.full is None:
            from tokenizers import Tokenizer

            self.full = Tokenizer.from_file(self.full_path)
        return np.array(self.full.encode(text, add_special_tokens=False).ids, np.uint32)

    def encode(self, texts: list[str | None], added: bool = False) -> list[np.ndarray]:
        """uint32 ids of each text; null counts as empty. With ``added``, added tokens inside a text get their own id."""
        if added and self.added is not None:
            whole = {i: self._full(t) for i, t in enumerate(texts) if t and self.added.search(t)}
            if whole:
                plain = self.encode([None if i in whole else t for i, t in enumerate(texts)])
                return [whole.get(i, ids) for i, ids in enumerate(plain)]
        if self.n > _MOST_FORMS:
            self._clear()
        number = self.at.__getitem__
        which = [
            np.array(list(map(number, _CUT.findall(t))), np.int64) if t and not _UNSURE.search(t) else None for t in texts
        ]
        self._learn()
        out = []
        for text, forms in zip(texts, which, strict=True):
            if not text:
                out.append(np.zeros(0, np.uint32))
            elif forms is None:
                out.append(np.array(self.model.encode_ordinary(text), np.uint32))
            else:
                starts = self.ends[forms]
                lengths = self.ends[forms + 1] - starts
                stops = np.cumsum(lengths)
                out.append(self.ids[np.arange(stops[-1]) + np.repeat(starts - stops + lengths, lengths)])
        return out


@lru_cache(maxsize=2)
def byte_bpe(ranks_path: str | None = None, pattern: str | None = None) -> ByteBPE:
    """The public 50k byte vocabulary by default; one instance a Python worker."""
    from tilegraph import _tokenizer_assets

    full = _tokenizer_assets.path("byte_bpe_50k.json") if ranks_path is None else None
    return ByteBPE(ranks_path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), pattern or _tokenizer_assets.PATTERN, full)
