"""Byte-level BPE in two forms: a pair occurrence index (encode, decode) and a prefix recurrence (counts).

Both read a public ``tokenizer.json`` whose text the driver broadcasts (about 1.5 MB, whatever the input size).
Pieces are what the byte-level splitting pattern cuts a text into; merges never cross a piece, so every result
is worked out once per distinct piece and looked up for its repeats. The tables of known pieces are bounded.
"""

from __future__ import annotations

import heapq
import json
import re
import unicodedata
from functools import lru_cache

#: Unicode White_Space as a character class body.
WHITE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
WHITE_CHARS = "".join(map(chr, (*range(9, 14), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)))
#: Letters and numbers of Unicode 16, which the tokenizers library knows and Python 3.13 does not.
UNICODE_16 = {
    "L": (
        (0x1C89, 0x1C8A), (0xA7CB, 0xA7CD), (0xA7DA, 0xA7DC), (0x105C0, 0x105F3), (0x10D4A, 0x10D65), (0x10D6F, 0x10D85),
        (0x10EC2, 0x10EC4), (0x11380, 0x11389), (0x1138B, 0x1138B), (0x1138E, 0x1138E), (0x11390, 0x113B5),
        (0x113B7, 0x113B7), (0x113D1, 0x113D1), (0x113D3, 0x113D3), (0x11BC0, 0x11BE0), (0x13460, 0x143FA),
        (0x16100, 0x1611D), (0x16D40, 0x16D6C), (0x18CFF, 0x18CFF), (0x1E5D0, 0x1E5ED), (0x1E5F0, 0x1E5F0),
    ),
    "N": (
        (0x10D40, 0x10D49), (0x116D0, 0x116E3), (0x11BF0, 0x11BF9), (0x16130, 0x16139), (0x16D70, 0x16D79),
        (0x1CCF0, 0x1CCF9), (0x1E5F1, 0x1E5FA),
    ),
}
MAX_PIECES = 500_000
#: Pieces whose prefix counts a worker remembers: some 200 bytes each.
MAX_PREFIXED = 1_000_000
MAX_PAIRS = 1_000_000
SHIFT = 20


def _ranges(initial: str, end: int) -> str:
    """Character class body of all code points below ``end`` whose general category begins with ``initial``."""
    newer = {c for low, high in UNICODE_16[initial] for c in range(low, high + 1)}
    found, start = [], None
    for code in range(end + 1):
        inside = code < end and (code in newer or unicodedata.category(chr(code))[0] == initial)
        if inside and start is None:
            start = code
        elif not inside and start is not None:
            found.append(f"\\U{start:08x}-\\U{code - 1:08x}")
            start = None
    return "".join(found)


@lru_cache(maxsize=2)
def piece_pattern(end: int = 0x110000) -> re.Pattern:
    """The byte-level splitting pattern; for texts below U+0100 its classes are small and three times as fast."""
    letter, number = _ranges("L", end), _ranges("N", end)
    return re.compile(
        f" ?[{letter}]+| ?[{number}]+|'(?:s|t|re|ve|m|ll|d)| ?[^{WHITE}{letter}{number}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+"
    )


def split_plain(text: str) -> list[str]:
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return piece_pattern().findall(text)
    return piece_pattern(0x100).findall(text)


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte: itself where printable, else the next free one from U+0100."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class ByteBpe:
    """Vocabulary, merges and both algorithms of one tokenizer file."""

    def __init__(self, spec: str):
        model = json.loads(spec)
        vocab, merges = model["model"]["vocab"], model["model"]["merges"]
        back = {c: b for b, c in enumerate(byte_symbols())}
        self.special = {t["content"]: t["id"] for t in model.get("added_tokens", ())}
        size = max([*vocab.values(), *self.special.values()]) + 1
        self.token_bytes: list[bytes] = [b""] * size
        for token, i in vocab.items():
            if token not in self.special:
                self.token_bytes[i] = bytes(back[c] for c in token)
        for token, i in self.special.items():
            self.token_bytes[i] = token.encode()
        self.byte_id = [vocab[c] for c in byte_symbols()]
        self.rank_of: dict[int, int] = {}
        self.pairs: list[tuple[int, int, int]] = []
        self.born = dict.fromkeys(self.byte_id, -1)  # the rank whose merge makes a token
        self.halves: dict[int, tuple[int, int]] = {}
        for rank, pair in enumerate(merges):
            left, right = pair.split(" ") if isinstance(pair, str) else pair
            a, b, made = vocab[left], vocab[right], vocab[left + right]
            if made in self.born or a not in self.born or b not in self.born:
                raise ValueError("merges must make each token once and out of earlier ones")
            self.born[made] = rank
            self.halves[made] = (a, b)
            self.rank_of[a << SHIFT | b] = rank
            self.pairs.append((a, b, made))
        self.by_bytes = {self.token_bytes[i]: i for i in self.born}
        self.reach: dict[bytes, int] = {}  # longest token that ends in these two bytes
        for token in self.by_bytes:
            self.reach[token[-2:]] = max(self.reach.get(token[-2:], 1), len(token))
        self._special = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self._joins: dict[int, bool] = {}
        #: Results by piece, kept for the life of a worker: counts, those of all prefixes, ids as text, decoded bytes.
        self.totals: dict[str, int] = {}
        self.prefixes: dict = {}
        self.written: dict[str, str] = {}
        self.read_back: dict[str, bytes] = {}

    def pieces(self, text: str) -> list[str]:
        """The pieces of a whole text in order; special strings are pieces of their own."""
        if self._special is None or not self._special.search(text):
            return split_plain(text)
        out: list[str] = []
        for i, part in enumerate(self._special.split(text)):
            out += [part] if i % 2 else split_plain(part)
        return out

    # -- pair occurrence index ------------------------------------------------------------------------------

    def encode_pieces(self, pieces) -> list[list[int]]:
        """Token ids of every piece, by one index from pair to its positions over all the pieces.

        Ranks that have a position are taken in ascending order; a merge changes its two neighbours' pairs, which
        go to the lists of their own (always later) ranks. Positions that an earlier merge has made stale are
        passed over.
        """
        symbols: list[int] = []
        after: list[int] = []
        before: list[int] = []
        starts: list[int] = []
        index: dict[int, list[int]] = {}
        rank_of, pairs, byte_id, special = self.rank_of, self.pairs, self.byte_id, self.special
        for piece in pieces:
            at = len(symbols)
            starts.append(at)
            if piece in special:
                symbols.append(special[piece])
                after.append(-1)
                before.append(-1)
                continue
            ids = [byte_id[b] for b in piece.encode("utf-8")]
            n = len(ids)
            symbols += ids
            after += range(at + 1, at + n + 1)
            before += range(at - 1, at + n - 1)
            before[at] = after[-1] = -1
            for i in range(n - 1):
                rank = rank_of.get(ids[i] << SHIFT | ids[i + 1])
                if rank is not None:
                    if rank in index:
                        index[rank].append(at + i)
                    else:
                        index[rank] = [at + i]
        active = list(index)
        heapq.heapify(active)
        while active:
            rank = heapq.heappop(active)
            a, b, made = pairs[rank]
            where = index.pop(rank)
            if a == b:
                where.sort()  # equal neighbours overlap: leftmost first
            for i in where:
                j = after[i]
                if symbols[i] != a or j < 0 or symbols[j] != b:
                    continue
                symbols[i], symbols[j] = made, -1
                k, h = after[j], before[i]
                after[i] = k
                if k >= 0:
                    before[k] = i
                    late = rank_of.get(made << SHIFT | symbols[k])
                    if late is not None:
                        if late in index:
                            index[late].append(i)
                        else:
                            index[late] = [i]
                            heapq.heappush(active, late)
                if h >= 0:
                    late = rank_of.get(symbols[h] << SHIFT | made)
                    if late is not None:
                        if late in index:
                            index[late].append(h)
                        else:
                            index[late] = [h]
                            heapq.heappush(active, late)
        ends = [*starts[1:], len(symbols)]
        return [[s for s in symbols[i:j] if s >= 0] for i, j in zip(starts, ends)]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.token_bytes.__getitem__, ids))

    # -- prefix recurrence ----------------------------------------------------------------------------------

    def stays_apart(self, left: int, right: int) -> bool:
        """Whether the merges leave the border between two neighbouring tokens open.

        At the border lie, one after another, the right ends of ``left`` and the left ends of ``right``. The border
        closes if a merge of two of them comes up while both are there: not before either is made, and before its
        own enclosing merge. Equal ranks mean one overlapping pair, where the leftmost merge wins.
        """
        key = left << SHIFT | right
        known = self._joins.get(key)
        if known is not None:
            return known
        born, halves, rank_of = self.born, self.halves, self.rank_of
        heads = [(right, len(self.pairs))]
        while heads[-1][0] in halves:
            token = heads[-1][0]
            heads.append((halves[token][0], born[token]))
        tail, tail_end, apart = left, len(self.pairs), True
        while apart:
            for head, head_end in heads:
                rank = rank_of.get(tail << SHIFT | head)
                if rank is not None and rank < tail_end and rank <= head_end:
                    apart = False
                    break
            if tail not in halves:
                break
            tail_end, tail = born[tail], halves[tail][1]
        if len(self._joins) >= MAX_PAIRS:
            self._joins.clear()
        self._joins[key] = apart
        return apart

    def prefix_counts(self, piece: bytes) -> list[int]:
        """Token counts of all byte prefixes of a piece, the empty one first.

        The encoding of a prefix ends in the one token that stays apart from the last token of the shorter prefix
        before it, so its count is that prefix's count plus one.
        """
        counts, lasts = [0], [-1]
        by_bytes, reach, joins, apart = self.by_bytes, self.reach, self._joins, self.stays_apart
        for end in range(1, len(piece) + 1):
            for start in range(max(0, end - reach.get(piece[max(0, end - 2) : end], 1)), end):
                token = by_bytes.get(piece[start:end])
                if token is None:
                    continue
                if start:
                    last = lasts[start]
                    known = joins.get(last << SHIFT | token)
                    if not (apart(last, token) if known is None else known):
                        continue
                counts.append(counts[start] + 1)
                lasts.append(token)
                break
        return counts


@lru_cache(maxsize=2)
def load(spec: str) -> ByteBpe:
    return ByteBpe(spec)
