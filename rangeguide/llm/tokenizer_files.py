"""Public tokenizer files, and how their libraries cut text before merging.

The libraries and the regex module may carry different versions of the Unicode tables, so a few
code points are letters or digits for one and unassigned for the other.  `splitter` finds those
once a process, by asking the library itself about code points that this Python calls unassigned,
and falls back to a corrected pattern for the texts that contain one.
"""

from __future__ import annotations

import base64
import importlib.util
import os
import unicodedata

import regex

from .words import process_cache

FOLDER = "/opt/tokenizers"


def _package():
    from rangeguide import _tokenizer_assets

    return _tokenizer_assets


def path(name: str, folder: str | None = None) -> str:
    """Place of a vocabulary file; folder is a parameter, by default the installed package's."""
    if folder:
        return os.path.join(folder, name)
    if importlib.util.find_spec("rangeguide._tokenizer_assets"):
        return _package().path(name)
    return os.path.join(FOLDER, name)


def pattern() -> str:
    return _package().PATTERN


def load_ranks(file: str) -> dict[bytes, int]:
    key = ("ranks", file)
    cache = process_cache()
    if key not in cache:
        with open(file, "rb") as f:
            cache[key] = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
    return cache[key]


def _tiktoken_says(cls: str):
    import tiktoken

    one = tiktoken.Encoding("class", pat_str=cls, mergeable_ranks={bytes([i]): i for i in range(256)}, special_tokens={})
    return lambda ch: bool(one.encode_ordinary(ch))


def _tokenizers_says(cls: str):
    from tokenizers import Regex, pre_tokenizers

    cut = pre_tokenizers.Split(Regex(cls), "removed")
    return lambda ch: not cut.pre_tokenize_str(ch)


def _ranges(points: list[int]) -> str:
    out: list[list[int]] = []
    for p in points:
        if out and p == out[-1][1] + 1:
            out[-1][1] = p
        else:
            out.append([p, p])
    return "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in out)


class Splitter:
    """findall over PATTERN as the named library would do it."""

    def __init__(self, library: str):
        says = {"tiktoken": _tiktoken_says, "tokenizers": _tokenizers_says}[library]
        fast = pattern()
        self.fast = regex.compile(fast).findall
        unassigned = [p for p in range(0x110000) if not 0xD800 <= p < 0xE000 and unicodedata.category(chr(p)) == "Cn"]
        wrong: list[int] = []
        sets = {}
        for cls in (r"\p{L}", r"\p{N}", r"\s"):
            mine, theirs = regex.compile(cls).match, says(cls)
            assigned = {p for p in unassigned if mine(chr(p))}
            differ = [p for p in assigned if not theirs(chr(p))]
            wrong += differ
            sets[cls] = _ranges(sorted(differ))
        self.any_wrong = regex.compile(f"[{_ranges(sorted(set(wrong)))}]").search if wrong else None
        letter = f"[\\p{{L}}--[{sets[r'\p{L}']}]]" if sets[r"\p{L}"] else r"\p{L}"
        digit = f"[\\p{{N}}--[{sets[r'\p{N}']}]]" if sets[r"\p{N}"] else r"\p{N}"
        other = f"[^\\s{letter}{digit}]"
        slow = fast.replace(r"[^\s\p{L}\p{N}]", other).replace(r" ?\p{L}+", f" ?{letter}+").replace(r" ?\p{N}+", f" ?{digit}+")
        self.slow = regex.compile(slow, regex.V1).findall if wrong else self.fast

    def __call__(self, text: str) -> list[str]:
        try:  # a quick way to see that no code point is above 255
            text.encode("latin-1")
        except UnicodeEncodeError:
            if self.any_wrong is not None and self.any_wrong(text):
                return self.slow(text)
        return self.fast(text)


def splitter(library: str) -> Splitter:
    cache = process_cache()
    if ("splitter", library) not in cache:
        cache["splitter", library] = Splitter(library)
    return cache["splitter", library]
