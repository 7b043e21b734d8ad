"""Ids of a public tokenizer, each distinct word encoded once in a worker."""

from __future__ import annotations

import json
import os
import re
import struct

from .common import worker_cache

#: Words remembered by a worker, some 200 bytes each; beyond that it starts anew.
REMEMBERED = 1_200_000
#: Blanks at which any text may be cut: the tokenizer drops them and joins nothing across them.
CUT = r"[ \t\r\n]+"
#: Texts of these characters alone are their own composed form, and lower case changes each by itself.
PLAIN = r"[\t\n\r -~À-ÖØ-öø-ÿ]*"
#: What the tokenizer takes as a word: its own pattern, and the same over lower-case plain texts.
OWN_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
PLAIN_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-zß-öø-ÿ0-9]+"


def default_path() -> str:
    from pathmatch import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class WordTokenizer:
    """The ids of whole texts as little-endian unsigned 32-bit bytes.

    For tokenizers that drop white space before anything else, so that the ids of a text
    are those of its words, one after another.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.tokenizer = Tokenizer.from_file(path)
        self.known: dict[str, bytes] = {}
        self.cut, self.plain, self.words = re.compile(CUT).split, re.compile(PLAIN).fullmatch, re.compile(PLAIN_PATTERN).findall
        form = json.loads(self.tokenizer.to_str())
        steps = [x["type"] for x in form["normalizer"]["normalizers"]]
        self.splits = steps == ["NFC", "Replace", "Lowercase"] and form["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"] == OWN_PATTERN

    def ids(self, text: str | None) -> bytes:
        """Plain texts go by the tokenizer's own words, which repeat most; all others, and those
        that may hold a special token, by what stands between blanks."""
        text = text or ""
        if self.splits and self.plain(text) and "<|" not in text:
            words = self.words(text.lower())
        else:
            words = self.cut(text)
        try:
            return b"".join([self.known[w] for w in words])
        except KeyError:
            self._learn(words)
            return b"".join([self.known[w] for w in words])

    def _learn(self, words: list[str]) -> None:
        if len(self.known) > REMEMBERED:
            self.known.clear()
        new = list({w for w in words if w not in self.known})
        for word, found in zip(new, self.tokenizer.encode_batch_fast(new, add_special_tokens=False), strict=True):
            self.known[word] = struct.pack(f"<{len(found.ids)}I", *found.ids)


def tokenizer(path: str) -> WordTokenizer:
    cache = worker_cache()
    if path not in cache:
        cache[path] = WordTokenizer(path)
    return cache[path]
