"""Token counts of every prefix by dynamic programming.

A byte string has exactly one valid byte-pair encoding, and a sequence of tokens is that
encoding exactly when each neighbouring pair survives merging on its own.  So the last
token at position ``i`` is the one vocabulary entry ending there that is compatible with
the last token at its own start, and ``count[i] = count[start] + 1``: one pass gives the
count at every prefix.  Pre-tokens are independent, so their tables are cached and joined;
the few places where a prefix would be split otherwise than the whole text (white-space
runs, contractions, the special string) are closed units with a rule of their own.

``prefix_counts`` emits per document ``deltas``: one signed byte per character, the change
of the token count when that character is appended.  ``tokens_at``, ``longest_prefix`` and
``budget_cuts`` answer truncation and budget questions from it without encoding again.

Defined cases: null text counts as empty (0 tokens, no deltas); texts of any length are
processed whole; repeated rows and null ids pass through; an empty table gives no rows.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, shared

LIMIT = 512
#: Fixed value: a pre-token of the vocabulary, with white space kept in units closed under prefixes.
_WORD = r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}+|[^\s\p{L}\p{N}]+"
UNITS = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)(?: \p{L}+| \p{N}+| [^\s\p{L}\p{N}]+|\s(?:" + _WORD + r"))?|\s+"
CONTRACTIONS = ("'s", "'t", "'re", "'ve", "'m", "'ll", "'d")
CACHED_UNITS = 800_000
CACHED_PAIRS = 400_000
CHUNK_CHARS = 1 << 20


def splits(ranks: dict[bytes, int]) -> tuple[list[int], list[int]]:
    """For every token the two tokens whose merge makes it; a single byte has itself on both sides."""
    left, right = list(range(len(ranks))), list(range(len(ranks)))
    for token, rank in ranks.items():
        parts = [token[i : i + 1] for i in range(len(token))]
        while len(parts) > 2:  # plain merging by rank, with what is known before this token
            offers = [ranks.get(a + b, rank) for a, b in zip(parts, parts[1:])]
            low = min(offers)
            if low >= rank:
                break
            at = offers.index(low)
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        if len(parts) == 2:
            left[rank], right[rank] = ranks[parts[0]], ranks[parts[1]]
    return left, right


class PrefixCounter:
    """Prefix tables of units under one vocabulary; ``deltas(text)`` is the table of a text."""

    def __init__(self, path: str):
        import regex

        self.ranks = bpe.ranks(path)
        self.left, self.right = splits(self.ranks)
        self.merges = {a << 20 | b: rank for rank, (a, b) in enumerate(zip(self.left, self.right)) if a != rank}
        #: Every ending of a token, with the token's rank if it is one itself: a walk back from a place stops where no token can go on.
        self.endings: dict[bytes, int] = {token[k:]: -1 for token in self.ranks for k in range(1, len(token))} | self.ranks
        self.split = regex.compile(UNITS).findall
        self.pairs: dict[int, bool] = {}
        self.trail: tuple[bytes, list[int], list[int]] = (b"", [0], [-1])
        owner = self

        class Tables(dict):
            def __missing__(self, unit: str) -> bytes:
                made = owner.unit_deltas(unit)
                if len(unit) <= 64:
                    if len(self) >= CACHED_UNITS:
                        self.clear()
                    self[unit] = made
                return made

        self.tables = Tables()

    def survives(self, a: int, b: int) -> bool:
        """Whether two neighbouring tokens stay apart when their bytes are merged by rank.

        The merges inside both are undone from the last to the first; the two stay apart if at no point a merge across
        the border would have come before the merge that is undone.
        """
        key = a << 20 | b
        known = self.pairs.get(key)
        if known is None:
            left, right, merges = self.left, self.right, self.merges
            limit, known = 1 << 40, True
            while True:
                if merges.get(a << 20 | b, limit) < limit:
                    known = False
                    break
                inner_a, inner_b = right[a], left[b]
                if inner_a == a and inner_b == b:
                    break
                # merges run in the order of ranks, equal ranks from the left: undo the later of the two
                if inner_b == b or (inner_a != a and a > b):
                    a, limit = inner_a, a
                else:
                    b, limit = inner_b, b + 1
            if len(self.pairs) >= CACHED_PAIRS:
                self.pairs.clear()
            self.pairs[key] = known
        return known

    def piece_counts(self, piece: str) -> list[int]:
        """Tokens of piece[:0], piece[:1], piece[:2], ... for a string that is one pre-token at any cut.

        The table of the piece before is kept, and what both begin with is not done again.
        """
        data = piece.encode()
        before, count, last = self.trail
        same, most = 0, min(len(data), len(before))
        while same < most and data[same] == before[same]:
            same += 1
        del count[same + 1 :], last[same + 1 :]
        endings, pairs, survives = self.endings.get, self.pairs.get, self.survives
        for end in range(same + 1, len(data) + 1):
            best = -1
            for start in range(end - 1, -1, -1):
                rank = endings(data[start:end])
                if rank is None:
                    break
                if rank >= 0:
                    # exactly one token ending here follows the tokens before its start
                    if start:
                        stays = pairs(last[start] << 20 | rank)
                        if not (survives(last[start], rank) if stays is None else stays):
                            continue
                    best, chosen = start, rank
                    break
            count.append(count[best] + 1)
            last.append(chosen)
        self.trail = data, count, last
        if len(data) == len(piece):
            return count if len(data) < 4096 else count[:]
        return [0, *(n for n, following in zip(count[1:], data[1:] + b"x") if following & 0xC0 != 0x80)]

    def word_counts(self, word: str) -> list[int]:
        if word in CONTRACTIONS and len(word) == 3:
            return [0, 1, 1 + self.piece_counts(word[1])[1], self.piece_counts(word)[-1]]
        return self.piece_counts(word)

    def unit_counts(self, unit: str) -> list[int]:
        spaces = len(unit) - len(unit.lstrip())
        if spaces == len(unit) or spaces < 2 and (not spaces or unit[0] == " "):
            return self.word_counts(unit)
        run, word = unit[:spaces], unit[spaces:]
        blank = list(self.piece_counts(run))
        head = blank[-2]
        if run[-1] == " ":
            return blank + [head + n for n in self.piece_counts(" " + word)[2:]]
        head += self.piece_counts(run[-1])[-1]
        return blank + [head + n for n in self.word_counts(word)[1:]]

    def unit_deltas(self, unit: str) -> bytes:
        # one character adds at most its bytes (4); a token of at most 128 bytes replaces at most 127 others: a signed byte holds it
        return bytes([after - before & 255 for before, after in itertools.pairwise(self.unit_counts(unit))])

    def deltas_of(self, texts: list[str], most: int = CHUNK_CHARS) -> Iterator[bytes]:
        """``deltas`` of many texts, a bounded stretch at a time: its new units are done in order, so that neighbours share beginnings."""
        part, held = [], 0
        for k, text in enumerate(texts):
            part.append(text)
            held += len(text)
            if held >= most or k == len(texts) - 1:
                units = [None if bpe.END_OF_TEXT in t else self.split(t) for t in part]
                for unit in sorted(set().union(*(u for u in units if u)).difference(self.tables)):
                    self.tables[unit]
                for t, u in zip(part, units):
                    yield self.deltas(t) if u is None else b"".join(map(self.tables.__getitem__, u))
                part, held = [], 0

    def ordinary(self, text: str) -> bytes:
        return b"".join(map(self.tables.__getitem__, self.split(text)))

    def deltas(self, text: str) -> bytes:
        if bpe.END_OF_TEXT not in text:
            return self.ordinary(text)
        out, special = [], bpe.END_OF_TEXT
        segments = text.split(special)
        for k, segment in enumerate(segments):
            if k == len(segments) - 1:
                out.append(self.ordinary(segment))
                break
            # inside the special string a prefix is ordinary text; at its end it is one token
            own = self.ordinary(segment)
            longer = np.frombuffer(self.ordinary(segment + special[:-1]), np.int8)
            whole = int(np.frombuffer(own, np.int8).sum(dtype=np.int64)) + 1
            before = int(longer.sum(dtype=np.int64))
            out += [longer.tobytes(), np.array([whole - before], np.int8).tobytes()]
        return b"".join(out)


@lru_cache(maxsize=2)
def counter(path: str) -> PrefixCounter:
    return PrefixCounter(path)


def prefix_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = bpe.RANK_FILE) -> DataFrame:
    """(id, n_bytes, n_tokens, deltas) for every row; see the module's text for ``deltas``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared.claim_worker("token_counts", counter.cache_clear)
        table = counter(bpe.locate(vocabulary))
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            deltas = list(table.deltas_of(texts))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([len(t.encode()) for t in texts], pa.int64()),
                    pa.array([int(np.frombuffer(d, np.int8).sum(dtype=np.int64)) for d in deltas], pa.int64()),
                    pa.array(deltas, pa.binary()),
                ],
                ["key", "n_bytes", "n_tokens", "deltas"],
            )

    shared.modest_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("key"), F.col(text_col).alias("text")).mapInArrow(run, f"key {kind}, n_bytes long, n_tokens long, deltas binary").withColumnRenamed("key", id_col)


def tokens_at(deltas: bytes, position: int) -> int:
    """Tokens of the first ``position`` characters."""
    return int(np.frombuffer(deltas, np.int8, count=min(position, len(deltas))).sum(dtype=np.int64))


def longest_prefix(deltas: bytes, budget: int) -> int:
    """Most characters whose prefix takes at most ``budget`` tokens."""
    within = np.flatnonzero(np.cumsum(np.frombuffer(deltas, np.int8), dtype=np.int64) <= budget)
    return int(within[-1]) + 1 if len(within) else 0


def budget_cuts(counted: DataFrame, budget: int, out_col: str = "keep_chars") -> DataFrame:
    """``counted`` (output of ``prefix_counts``) with the longest prefix, in characters, that fits ``budget``."""

    @F.pandas_udf("long")
    def cut(deltas):
        return deltas.map(lambda d: longest_prefix(d or b"", budget))

    return counted.withColumn(out_col, cut("deltas"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = prefix_counts(shared.table(spark, sf_dir, "documents"))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > LIMIT).alias("over_limit"))
