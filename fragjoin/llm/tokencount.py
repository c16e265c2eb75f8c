"""Token counts at every prefix by dynamic programming over byte-pair tokens.

For a byte-pair vocabulary, an id sequence is the encoding of its bytes exactly when each
neighbouring pair of ids is the encoding of the pair's bytes. So the last id of a prefix is the
one suffix token that fits the last id of what comes before it, and the count at a prefix is one
more than the count there. One left-to-right pass over a piece (a match of the pre-split pattern)
stores the exact count at each of its byte prefixes; pieces are independent, so a text's count at
any prefix is the sum of its whole pieces and one stored entry. Truncation and budget questions read the
stored counts, nothing is encoded again.

A special string inside a text is one id, as is the library's default. Memory: distinct pieces
in a cache that empties at ``CACHE`` entries, one text at a time, one byte for each byte of a piece.

Defined results: null text is the empty text with no ids; repeated rows count each; empty tables give empty results;
a row without id keeps its null id; other columns are left out. A piece of any length (a run of a million letters, digits,
spaces or line feeds) costs time in proportion to its length.
"""

from __future__ import annotations

import functools
import json
from array import array
from bisect import bisect_right
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.llm.common import ship, table

VOCAB = "byte_bpe_50k.json"
LIMIT = 1024
CACHE = 400_000
HEAD = 6
ONE = (1,)
#: Code points up to which the places of a piece are tried one by one.
SHORT = 16


def default_path() -> str:
    from fragjoin import _tokenizer_assets

    return _tokenizer_assets.path(VOCAB)


def _byte_letters() -> dict[str, int]:
    """The printable stand-ins of bytes in byte-level vocabularies: printable Latin-1 is itself, the rest follow from 256."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in own]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(other)}


class _Memo(dict):
    def __init__(self, make):
        super().__init__()
        self.make = make

    def __missing__(self, key):
        if len(self) >= CACHE:
            self.clear()
        self[key] = value = self.make(key)
        return value


class PrefixCounter:
    """Exact token counts at every prefix for the vocabulary in a tokenizers JSON file."""

    def __init__(self, path: str):
        from fragjoin import _tokenizer_assets
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = _byte_letters()
        raw = lambda s: bytes(letters[c] for c in s)
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        # Numbers in order of merging: bytes first, then what each merge makes.
        number = {bytes([b]): b for b in range(256)}
        self._parts: list[tuple[int, int]] = [(b, b) for b in range(256)]
        self._joined: dict[tuple[int, int], int] = {}
        strings = [bytes([b]) for b in range(256)]
        for x, y in merges:
            a, b = number[raw(x)], number[raw(y)]
            made = strings[a] + strings[b]
            self._joined[a, b] = k = len(strings)
            number.setdefault(made, k)
            self._parts.append((a, b))
            strings.append(made)
        self.specials = [t["content"] for t in spec.get("added_tokens", []) if t.get("special")]
        self._split_special = regex.compile("(" + "|".join(map(regex.escape, self.specials)) + ")") if self.specials else None
        self._find = regex.compile(_tokenizer_assets.PATTERN).findall
        self._fits = _Memo(self._pair_fits)
        # Only what its own merge can still build is ever the end of an encoding.
        self._tokens = {t: k for t, k in number.items() if k < 256 or self._stable(*self._parts[k], k)}
        # Lengths that a token can have by its last three bytes (two, where no token has those three), longest first.
        two, three = {}, {}
        for t in self._tokens:
            if len(t) == 2:
                two[t] = (2, 1)
            elif len(t) > 2:
                three.setdefault(t[-3:], set()).add(len(t))
        self._two = two
        self._three = {e: (*sorted(sizes, reverse=True), *two.get(e[1:], (1,))) for e, sizes in three.items()}
        self._heads = _Memo(self._head)
        self.counts = _Memo(self._count_piece)  # piece -> counts at 1..n bytes
        self.total = _Memo(lambda piece: self.counts[piece][-1])

    def _stable(self, left: int, right: int, below: int) -> bool:
        """Whether the edge between two tokens is still there when merge ``below`` is reached.

        The tokens at an edge came from smaller ones; walking both back in order of their merges
        shows each pair that ever met at the edge. The edge would have gone if such a pair
        merges before the younger of the two was made.
        """
        parts, joined = self._parts, self._joined
        while True:
            k = joined.get((left, right))
            if k is not None and k < below:
                return False
            # Undo the younger of the two; at equal age the right one was made later.
            if left > right:
                below, left = left, (parts[left][1] if left >= 256 else -1)
                if left < 0:
                    return True
            elif right >= 256:
                below, right = right + 1, parts[right][0]
            elif left >= 256:
                below, left = left, parts[left][1]
            else:
                return True

    def _pair_fits(self, pair: int) -> bool:
        return self._stable(pair >> 20, pair & 0xFFFFF, 1 << 30)

    def _advance(self, data: bytes, last: list[int], counts: list[int]) -> None:
        """Append the states of the prefixes that are still missing."""
        find, fits, two, three = self._tokens.get, self._fits, self._two.get, self._three.get
        for i in range(len(last), len(data) + 1):
            for size in three(data[i - 3 : i] if i > 2 else b"") or two(data[i - 2 : i] if i > 1 else b"", ONE):
                j = i - size
                if j < 0:
                    continue
                t = find(data[j:i])
                if t is not None and (not j or fits[last[j] << 20 | t]):
                    last.append(t)
                    counts.append(counts[j] + 1)
                    break

    def _head(self, data: bytes) -> tuple[list[int], list[int]]:
        last, counts = [0], [0]
        self._advance(data, last, counts)
        return last, counts

    def _count_piece(self, piece: str):
        # A prefix's state depends on nothing after it: pieces with one beginning share its states.
        data = piece.encode()
        last, counts = self._heads[data[:HEAD]]
        last, counts = last[:], counts[:]
        self._advance(data, last, counts)
        return bytes(counts[1:]) if len(data) < 256 else array("I", counts[1:])

    def sections(self, text: str) -> list[str]:
        """Text and special strings in turn (odd places are special)."""
        return self._split_special.split(text) if self._split_special and any(s in text for s in self.specials) else [text]

    def count(self, text: str) -> int:
        total = self.total
        return sum(sum(map(total.__getitem__, self._find(s))) if not i % 2 else 1 for i, s in enumerate(self.sections(text)))

    def prefixes(self, text: str) -> Prefixes:
        return Prefixes(self, text)


class Prefixes:
    """Counts at every prefix of one text; positions are code points."""

    def __init__(self, counter: PrefixCounter, text: str):
        self.counter, self.text = counter, text
        self.pieces: list[tuple[str, bool]] = []
        for i, s in enumerate(counter.sections(text)):
            self.pieces += [(s, True)] if i % 2 else [(p, False) for p in counter._find(s)]
        self.ends = list(accumulate((len(p) for p, _ in self.pieces), initial=0))
        self.sums = list(accumulate((1 if special else counter.total[p] for p, special in self.pieces), initial=0))

    def __len__(self) -> int:
        return self.sums[-1]

    def at(self, chars: int) -> int:
        """Exact token count of ``text[:chars]``."""
        chars = max(0, min(chars, len(self.text)))
        k = bisect_right(self.ends, chars) - 1  # whole pieces before the place
        tail = self.text[self.ends[k] : chars]
        # A look-ahead or a longer match may see past the cut: step back over what the cut can change.
        while k and not self.pieces[k - 1][1] and (not tail or tail.isspace()) and self.pieces[k - 1][0].isspace():
            k -= 1
            tail = self.text[self.ends[k] : chars]
        if not tail:
            return self.sums[k]
        if k < len(self.pieces) and self.pieces[k][1]:  # cut inside a special string: ordinary text again
            while k and not self.pieces[k - 1][1]:
                k -= 1
            tail = self.text[self.ends[k] : chars]
        pieces = self.counter._find(tail)
        whole = self.pieces[k][0] if k < len(self.pieces) else ""
        if len(pieces) == 1 and whole.startswith(tail) and not tail.isspace():
            return self.sums[k] + self.counter.counts[whole][len(tail.encode()) - 1]
        return self.sums[k] + sum(map(self.counter.total.__getitem__, pieces))

    def longest(self, budget: int) -> int:
        """Most code points whose prefix has at most ``budget`` tokens."""
        if len(self) <= budget:
            return len(self.text)
        k = bisect_right(self.sums, budget)  # the first piece end above the budget
        # A count inside a piece is at least the count before it, less what a white-space run may merge.
        for j in range(min(k + 2, len(self.pieces)) - 1, k - 2, -1):
            p = self._last_inside(j, budget)
            if p is not None:
                return p
        return self.ends[k - 1]

    def _last_inside(self, j: int, budget: int) -> int | None:
        """The last place in piece ``j`` (its end included) whose prefix has at most ``budget`` tokens."""
        low, high = self.ends[j], self.ends[j + 1]
        piece, special = self.pieces[j]
        if high - low > SHORT and not special:
            if self.at(high) <= budget:
                return high
            # Cut after its third code point a piece stays one piece, and a run of white space is one
            # piece with what comes before it in the run: the stored counts answer for all places at once.
            i = j
            while piece.isspace() and i and not self.pieces[i - 1][1] and self.pieces[i - 1][0].isspace():
                i -= 1
            start = self.ends[i]
            run = self.text[start:high]
            ends = accumulate(map(_utf8_size, run))
            counts, base = self.counter.counts[run], self.sums[i]
            fit = [n for n, e in enumerate(ends, 1) if base + counts[e - 1] <= budget and start + n > low + 3]
            fit = [n for n in fit[-2:] if start + n < high]
            if fit:
                return start + fit[-1]
            high = low + 3
        return next((p for p in range(high, low, -1) if self.at(p) <= budget), None)


def _utf8_size(c: str) -> int:
    return 1 if c < "\x80" else 2 if c < "\u0800" else 3 if c < "\U00010000" else 4


@functools.lru_cache(maxsize=2)
def counter(path: str) -> PrefixCounter:
    return PrefixCounter(path)


def token_counts(docs: DataFrame, text: str = "text", id_col: str = "doc_id", path: str | None = None, limit: int = LIMIT) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit, fit_chars): ``fit_chars`` is the longest prefix within ``limit`` tokens."""
    ship(docs.sparkSession)
    path = path or default_path()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = counter(path)
        for b in batches:
            size, n, fit = [], [], []
            for x in b.column(1):
                t = x.as_py() or ""
                size.append(len(t.encode()))
                n.append(k := c.count(t))
                fit.append(len(t) if k <= limit else _fit(c, t, limit))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(size, pa.int64()), pa.array(n, pa.int64()), pa.array([k > limit for k in n], pa.bool_()), pa.array(fit, pa.int64())], names=["doc_id", "n_bytes", "n_tokens", "over_limit", "fit_chars"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(work, "doc_id long, n_bytes long, n_tokens long, over_limit boolean, fit_chars long")


def _fit(c: PrefixCounter, text: str, limit: int) -> int:
    """The longest prefix in budget of a long text needs only a leading stretch that already exceeds it by whole pieces."""
    to = 16 * limit
    while to < len(text):
        lead = c.prefixes(text[:to])
        if len(lead) > limit + 64 and lead.sums[max(0, len(lead.sums) - 16)] > limit:
            return lead.longest(limit)
        to *= 4
    return c.prefixes(text).longest(limit)


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))
