"""What a Python worker keeps from batch to batch and task to task, a few objects at most."""

from __future__ import annotations

import re
from collections import OrderedDict
from collections.abc import Mapping

import numpy as np
import pyarrow as pa

from sigsieve.plans.grammar import literal_core

_KEPT: OrderedDict = OrderedDict()
MOST = 8


def kept(key, make):
    """The object of a key, made on first use; the one not used for longest goes."""
    if key not in _KEPT:
        _KEPT[key] = make()
        while len(_KEPT) > MOST:
            _KEPT.popitem(last=False)
    _KEPT.move_to_end(key)
    return _KEPT[key]


class SignatureRows(Mapping):
    """sig_id -> (literal, text or regex) in arrays, which take a fraction of a dict's memory in every worker."""

    def __init__(self, ids: np.ndarray, literal: np.ndarray, patterns: pa.LargeStringArray, also: dict[int, bytes]):
        order = np.argsort(ids, kind="stable")
        self.ids, self.literal, self.patterns = ids[order].astype(np.int64), literal[order].astype(bool), patterns.take(pa.array(order))
        if (self.ids[1:] == self.ids[:-1]).any():
            raise ValueError("sig_id must be unique")
        self.also = pa.array([also.get(s, b"") for s in self.ids.tolist()], pa.large_binary()) if also else None

    def place(self, sig: int) -> int:
        k = int(self.ids.searchsorted(sig))
        return k if k < len(self.ids) and self.ids[k] == sig else -1

    def known(self, sigs: np.ndarray) -> np.ndarray:
        """Which of the signatures have a row."""
        return np.searchsorted(self.ids, sigs, "right") > np.searchsorted(self.ids, sigs)

    def __len__(self) -> int:
        return len(self.ids)

    def __iter__(self):
        return iter(self.ids.tolist())

    def __contains__(self, sig) -> bool:
        return self.place(sig) >= 0

    def __getitem__(self, sig: int) -> tuple[bool, str]:
        k = self.place(sig)
        if k < 0:
            raise KeyError(sig)
        return bool(self.literal[k]), self.patterns[k].as_py()

    def may_match(self, sig: int, raw: bytes) -> bool:
        """Whether the scanned bytes have the signature's other run."""
        return self.also is None or self.also[self.place(sig)].as_py() in raw


class Core:
    """Search for a regex by its literal stretch: whether one of the heads lies before it, and the rest matches after it."""

    __slots__ = ("text", "heads", "rest")

    def __init__(self, text: str, heads: tuple[str, ...], rest):
        self.text, self.heads, self.rest = text, heads, rest

    def search(self, text: str) -> bool | None:
        p = text.find(self.text)
        while p >= 0:
            if text.endswith(self.heads, 0, p) and self.rest.match(text, p + len(self.text)):
                return True
            p = text.find(self.text, p + 1)
        return None


class Tests:
    """Search functions of signatures, compiled when first asked for.

    ``rows``: sig_id -> (literal, text) or (regex, text). Classes and folding are those of ASCII, as in
    the other engines. At most ``most`` compiled expressions are held; regexes that differ in a literal
    stretch only share what is compiled, as compiling takes many times what the search takes.
    """

    def __init__(self, rows: dict[int, tuple[bool, str]], most: int = 50_000):
        self.rows, self.most, self.compiled, self.shared = rows, most, {}, {}

    def make(self, pattern: str):
        core = literal_core(pattern)
        if core is None:
            return re.compile(pattern, re.ASCII)
        begin, end, text, heads = core
        key = pattern[:begin], pattern[end:]
        if key not in self.shared:
            if len(self.shared) >= self.most:
                self.shared.clear()
            re.compile("x".join(key), re.ASCII)  # a regex that is none fails as a whole
            self.shared[key] = heads, re.compile(key[1], re.ASCII)
        return Core(text, *self.shared[key])

    def all_of(self, sigs: list[int], text: str | None, raw: bytes) -> list[int]:
        """Those of the signatures that match."""
        return [s for s in sigs if self.rows.may_match(s, raw) and self(s, text)] if text is not None else []

    def __call__(self, sig: int, text: str) -> bool:
        own = self.compiled.get(sig)
        if own is None:
            literal, pattern = self.rows[sig]
            if literal:
                return pattern in text
            if len(self.compiled) >= self.most:
                self.compiled.clear()
            own = self.compiled[sig] = self.make(pattern)
        return own.search(text) is not None
