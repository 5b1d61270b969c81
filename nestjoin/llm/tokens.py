"""Token counts with the whole-token shortcut.

Offline, every vocabulary string is proven or not to encode alone as exactly one token (its merges are run once, and the
pre-tokeniser must leave it in one piece). A pre-token of a text that is among the proven strings counts one without any
merging; only the others are merged, each distinct one once while it stays in a bounded cache.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.common import map_texts

#: The pre-token pattern of byte-level BPE vocabularies of this family.
PRETOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
#: Merged pre-tokens that a task remembers at most.
CACHE = 1 << 18


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte: itself if printable in Latin-1, else the next free one from 256 up."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in plain else chr(next(rest)) for b in range(256)]


class Counter(dict):
    """Tokens of one pre-token: 1 for proven whole tokens, else by merging."""

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        super().__init__()
        self.library = Tokenizer.from_file(path)
        spec = json.loads(self.library.to_str())
        pre = spec["pre_tokenizer"] or {}
        if spec["model"]["type"] != "BPE" or spec["normalizer"] or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or not pre.get("use_regex", True):
            raise ValueError("the shortcut is proven for byte-level BPE without normaliser only")
        self.special = [t["content"] for t in spec["added_tokens"]]
        self.model, self.find = self.library.model, regex.compile(PRETOKEN).findall
        letters = byte_letters()
        self.letters, self.room = {i: c for i, c in enumerate(letters)}, 0
        back = {c: i for i, c in enumerate(letters)}
        for s in spec["model"]["vocab"]:
            try:
                plain = bytes(back[c] for c in s).decode()
            except (KeyError, UnicodeDecodeError):
                continue
            if plain not in self.special and self.find(plain) == [plain] and len(self.model.tokenize(s)) == 1:
                self[plain] = 1
        self.proven = len(self)
        self.whole = frozenset(self)

    def __missing__(self, piece: str) -> int:
        n = len(self.model.tokenize(piece.encode().decode("latin-1").translate(self.letters)))
        if len(self) - self.proven >= CACHE:
            for k in [k for k in self if k not in self.whole]:
                del self[k]
        self[piece] = n
        return n

    def count(self, text: str) -> int:
        if any(s in text for s in self.special):  # rare: the library itself finds special strings inside texts
            return len(self.library.encode(text, add_special_tokens=False).ids)
        return sum(map(self.__getitem__, self.find(text)))


_MADE: dict[str, Counter] = {}


def counter(path: str) -> Counter:
    return _MADE.get(path) or _MADE.setdefault(path, Counter(path))


def token_counts(df: DataFrame, tokenizer: str, limit: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) of every row; a narrow map, no shuffle, memory bounded by an Arrow batch.

    Null and empty texts have 0 bytes and tokens; repeated rows and null ids are kept row by row; other columns are not
    looked at, so their names can't clash; an empty table gives an empty result.
    """

    def make():
        count = counter(tokenizer).count
        return lambda texts: [[len(t.encode()) for t in texts], [count(t) for t in texts]]

    out = map_texts(df, id_col, text_col, make, [T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType())])
    return out.withColumn("over_limit", F.col("n_tokens") > limit)
