"""Byte-level BPE encoding and decoding by tree concatenation, exact to the tokenizers library.

Every text is cut into leaves of at most ``LEAF`` characters, wherever the cuts
fall. The leaves of all texts in a batch are encoded in one call that may use
several threads, and neighbours are joined level by level. A join encodes a
window around the cut again and lets it grow until both sides agree exactly:

* Between two places where the splitter must break whatever stands around
  them, the window's ids are final; both sides agree if they have a token
  boundary at the window's ends. Such places follow from the classes of two
  neighbouring characters, which are read off the library's own splitter.
* A long stretch of one class (a run of letters, digits, signs or blanks) has
  no such place. There the window is counted in tokens and agrees if its first
  token is the left side's and its last the right side's: inside one piece a
  BPE sequence is the library's own if and only if each pair of neighbours is.

Leaves and windows of plain Latin letters, ASCII signs and white space, on
which all Unicode versions agree, are encoded by tiktoken over the same ranks,
which is faster; others by the tokenizers library.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from functools import lru_cache

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from spillway.llm.shared import bounded_batches, in_slices, plain

#: Characters in a leaf, and the threads of a task that encode them.
LEAF, THREADS = 512, 2
#: Characters on each side of a cut that the first window may take, and from which on windows are also counted in tokens.
REACH, LONG = 24, 192
#: Tokens on each side of a cut in the first and the last window that is counted in tokens.
FIRST_TOKENS, MOST_TOKENS = 4, 1 << 20
#: Bytes of text in a result batch.
RESULT_BYTES = 1 << 20
DECODE_ROWS = 256
#: Texts in which letters, numbers and white space are the same for every splitter.
PLAIN = re.compile(r"[\t\n\r -~\u00c0-\u024f]*")
#: Fixed value: the pattern that splits text before byte-level merges.
SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: In a string of character classes (letter, number, sign, apostrophe, blank): where the splitter breaks in any surroundings.
SURE = re.compile(r"(?<=L)[^L]|(?<=N)[^N]|(?<=S)[LNW]|(?<=A)[NW]")


class Classes(dict):
    """The class of each code point as the library's splitter sees it, found out once per code point."""

    def __init__(self, split):
        super().__init__({ord("'"): "A"})
        self.split = split

    def __missing__(self, code: int) -> str:
        c = chr(code)
        for kind, beside in (("L", "a"), ("N", "1"), ("S", "!")):
            if len(self.split.pre_tokenize_str(beside + c + beside)) == 1:
                self[code] = kind
                return kind
        self[code] = "W"
        return "W"


class Codec:
    """One vocabulary file, opened where it is used; ``joins`` counts the joins made."""

    def __init__(self, path: str, leaf: int = LEAF, threads: int = THREADS):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # threads are this class's own
        self.leaf, self.threads, self.joins, self.pool = leaf, threads, 0, None
        self.whole = Tokenizer.from_file(path)
        self.whole.no_truncation()
        self.whole.no_padding()
        self.model = self.whole.model
        self.special = {t.content: i for i, t in self.whole.get_added_tokens_decoder().items()}
        self.marks = re.compile("|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) or r"(?!)")
        self.symbol_of = byte_symbols()
        self.bytes_of = token_bytes(self.whole.get_vocab(), set(self.special))
        self.classes = Classes(self.whole.pre_tokenizer)
        self.fast = self._ranked(path)

    def _ranked(self, path: str) -> tiktoken.Encoding | None:
        """The same vocabulary for tiktoken, if its ids follow the order of merges. The splitter must be the usual byte-level one."""
        with open(path, encoding="utf-8") as f:
            told = json.load(f)
        model, split = told["model"], told.get("pre_tokenizer") or {}
        if told.get("normalizer") is not None or split.get("type") != "ByteLevel" or split.get("add_prefix_space") or not split.get("use_regex", True):
            raise ValueError("only byte-level vocabularies with the usual splitter and without a normaliser can be joined")
        merges = [m if isinstance(m, list) else m.split(" ") for m in model.get("merges", [])]
        if any(model["vocab"].get(a + b) != 256 + i for i, (a, b) in enumerate(merges)):
            return None
        ranks = {b: i for i, b in enumerate(self.bytes_of) if i not in self.special.values()}
        return tiktoken.Encoding("plain", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens={})

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers."""
        parts: list[list[tuple[str, list[int]]]] = []  # of each text: special tokens, and what stands between them with its cuts
        leaves: list[str] = []
        for t in texts:
            own, at = [], 0
            for m in [*self.marks.finditer(t), None] if "<" in t or not self.special else [None]:
                s = t[at : m.start() if m else len(t)]
                n = -(-len(s) // self.leaf)
                cuts = [len(s) * i // n for i in range(n + 1)] if n else []
                leaves += [s[a:b] for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
                own.append((s, cuts))
                if m:
                    own.append((m[0], []))
                    at = m.end()
            parts.append(own)
        coded = iter(self.encoded(leaves))
        out = []
        for own in parts:
            ids: list[int] = []
            for k, (s, cuts) in enumerate(own):
                ids += [self.special[s]] if k % 2 else self.tree(s, cuts, coded)
            out.append(np.array(ids, "<u4").tobytes())
        return out

    def encoded(self, leaves: list[str]) -> list[list[int]]:
        """The ids of each leaf by itself, in ``threads`` shares at the same time; the encoders run without the interpreter's lock."""
        share = -(-len(leaves) // self.threads)
        if self.threads < 2 or share < 64:
            return [self.ids(s) for s in leaves]
        self.pool = self.pool or ThreadPoolExecutor(self.threads)  # the same threads for all batches: encoders keep caches by thread
        shares = self.pool.map(lambda k: [self.ids(s) for s in leaves[k * share : (k + 1) * share]], range(self.threads))
        return [ids for part in shares for ids in part]

    def ids(self, s: str) -> list[int]:
        """The ids of a text without special tokens, in one go."""
        if self.fast and PLAIN.fullmatch(s):
            return self.fast.encode_ordinary(s)
        return self.whole.encode(s, add_special_tokens=False).ids

    def tree(self, s: str, cuts: list[int], coded: Iterator[list[int]]) -> list[int]:
        """The ids of ``s`` from those of its leaves: neighbours are joined level by level."""
        nodes = [(next(coded), a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        while len(nodes) > 1:
            nodes = [self.joined(s, nodes[i], nodes[i + 1]) if i + 1 < len(nodes) else nodes[i] for i in range(0, len(nodes), 2)]
        return nodes[0][0] if nodes else []

    def joined(self, s: str, left_node: tuple, right_node: tuple) -> tuple:
        """The node of ``s[a:b]`` from those of ``s[a:mid]`` and ``s[mid:b]``."""
        self.joins += 1
        (left, a, mid), (right, _, b) = left_node, right_node
        reach = REACH
        while True:
            low, high = max(a, mid - reach), min(b, mid + reach)
            x = a if low == a else self.last_sure(s, low, mid, b)
            y = b if high == b else self.first_sure(s, mid, high)
            if x is not None and y is not None:
                k, j = self.tokens_of(reversed(left), len(s[x:mid].encode())), self.tokens_of(right, len(s[mid:y].encode()))
                if k is not None and j is not None:
                    return left[: len(left) - k] + (self.ids(s[x:y]) if x < y else []) + right[j:], a, b
            if reach >= LONG and (ids := self.joined_in_run(s, left, a, mid, right, b)) is not None:
                return ids, a, b
            reach *= 2

    def last_sure(self, s: str, low: int, mid: int, b: int) -> int | None:
        """The last place in ``s[low + 1 : mid + 1]`` where the splitter surely breaks."""
        kinds = s[low : min(mid + 1, b)].translate(self.classes)
        at = [m.start() for m in SURE.finditer(kinds)]
        return low + at[-1] if at else None

    def first_sure(self, s: str, mid: int, high: int) -> int | None:
        """The first place in ``s[mid : high + 1]`` where the splitter surely breaks."""
        m = SURE.search(s[mid - 1 : high + 1].translate(self.classes))
        return mid - 1 + m.start() if m else None

    def tokens_of(self, ids, n: int) -> int | None:
        """How many of the first ``ids`` make ``n`` bytes; None if a token lies across."""
        count = 0
        for i in ids if n else ():
            n -= len(self.bytes_of[i])
            count += 1
            if n <= 0:
                break
        return count if n == 0 else None

    def joined_in_run(self, s: str, left: list[int], a: int, mid: int, right: list[int], b: int) -> list[int] | None:
        """The ids of ``s[a:b]`` if the cut lies in a long stretch of one class and the sides agree within it."""
        w = FIRST_TOKENS
        while w <= MOST_TOKENS:
            k, j = min(w, len(left)), min(w, len(right))
            before = b"".join([self.bytes_of[i] for i in left[len(left) - k :]])
            after = b"".join([self.bytes_of[i] for i in right[:j]])
            while k < len(left) and before[0] & 0xC0 == 0x80:  # whole characters only
                k += 1
                before = self.bytes_of[left[len(left) - k]] + before
            while j < len(right) and self.bytes_of[right[j]][0] & 0xC0 == 0x80:
                after += self.bytes_of[right[j]]
                j += 1
            x, y = mid - len(before.decode()), mid + len(after.decode())
            if not self.one_piece(s, x, y, b):
                return None
            new = [t.id for t in self.model.tokenize("".join([self.symbol_of[c] for c in before + after]))]
            if (k == len(left) or new[0] == left[len(left) - k]) and (j == len(right) or new[-1] == right[j - 1]):
                return left[: len(left) - k] + new + right[j:]
            if k == len(left) and j == len(right):
                return None
            w *= 2
        return None

    def one_piece(self, s: str, x: int, y: int, b: int) -> bool:
        """Whether the splitter leaves ``s[x:y]`` whole, whatever stands before it: one class, no contraction's end, not a run of blanks up to a word."""
        kinds = set(s[x:y].translate(self.classes))
        if kinds == {"L"}:
            return "'" not in s[max(0, x - 2) : x]
        if kinds == {"W"}:
            return y == b or self.classes[ord(s[y])] == "W"
        return kinds == {"N"} or kinds <= {"S", "A"}

    def decode(self, ids: np.ndarray) -> str:
        return decoded(self.bytes_of, ids)


def decoded(bytes_of: list[bytes], ids: np.ndarray) -> str:
    return b"".join([bytes_of[i] for i in ids.tolist()]).decode("utf-8", "replace")


def token_bytes(vocabulary: dict[str, int], special: set[str]) -> list[bytes]:
    """The bytes of each id."""
    byte_of = {c: b for b, c in enumerate(byte_symbols())}
    out = [b""] * (max(vocabulary.values(), default=-1) + 1)
    for token, i in vocabulary.items():
        out[i] = token.encode() if token in special else bytes(byte_of[c] for c in token)
    return out


@lru_cache(2)
def opened(path: str, leaf: int, threads: int) -> Codec:
    """A worker process serves many tasks; it opens a vocabulary once."""
    return Codec(path, leaf, threads)


@lru_cache(2)
def bytes_by_id(path: str) -> list[bytes]:
    """What decoding needs of a vocabulary file."""
    with open(path, encoding="utf-8") as f:
        told = json.load(f)
    added = {t["content"]: t["id"] for t in told.get("added_tokens", [])}
    return token_bytes(told["model"]["vocab"] | added, set(added))


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, spare = [""] * 256, 256
    for b in range(256):
        if b in shown:
            out[b] = chr(b)
        else:
            out[b] = chr(spare)
            spare += 1
    return out


def encoder(path: str, leaf: int = LEAF, threads: int = THREADS):
    """An Arrow UDF text -> ids as little-endian unsigned 32-bit integers. Null reads as empty: no ids.

    Rows are independent: repeated texts get the same ids each.
    """

    bounded_batches()

    @F.arrow_udf("binary")
    def encode(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        codec = opened(path, leaf, threads)
        for batch in batches:
            for part in in_slices(plain(batch), RESULT_BYTES):
                yield pa.array(codec.encode_all(part.to_pylist()), pa.binary())

    return encode


def decoder(path: str):
    """An Arrow UDF ids -> text, special tokens kept; bytes that aren't UTF-8 become replacement characters.

    Null stays null; rows are independent, repeated ones give the same text.
    """

    bounded_batches()

    @F.arrow_udf("string")
    def decode(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        bytes_of = bytes_by_id(path)
        for batch in batches:
            for at in range(0, len(batch), DECODE_ROWS):
                yield pa.array([None if x is None else decoded(bytes_of, np.frombuffer(x, "<u4")) for x in batch.slice(at, DECODE_ROWS).to_pylist()], pa.string())

    return decode
