"""Token counts by rank-synchronous merging of ragged arrays.

The pre-tokens of a slice of texts that aren't counted yet lie in one flat array of symbols with an array of starts.
In each round every sequence merges all places of its lowest-ranked pair at once; sequences without a known pair leave
with the number of symbols that are left. Long sequences, which need very many rounds, keep their places filed by rank
between rounds, so that a round costs what it merges. Counts of frequent pre-tokens are remembered, within a bound.
"""

from __future__ import annotations

import functools
import heapq
import json
from collections.abc import Sequence

import numpy as np
from graphdigest import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.llm import common, pretokens

NONE = np.int64(1) << 40  # the rank of a pair that is never merged
#: Bytes of pre-tokens merged in one go, and bytes from which a pre-token is merged with filed places.
MERGE_BYTES, LONG = 1 << 19, 1 << 11


class Merges:
    """The merge table of a byte-level BPE file in the JSON form."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            data = json.load(f)
        model, vocab = data["model"], data["model"]["vocab"]
        if model["type"] != "BPE" or data.get("normalizer") or data["pre_tokenizer"]["type"] != "ByteLevel" or data["pre_tokenizer"].get("add_prefix_space"):
            raise ValueError(f"{path} is no plain byte-level BPE")
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        self.size = max(vocab.values()) + 1
        left, right, made = (np.array(x, dtype=np.int64) for x in zip(*((vocab[a], vocab[b], vocab[a + b]) for a, b in pairs)))
        self.made = made  # by rank
        self._file(left * self.size + right)
        self.first = np.array([vocab[c] for c in pretokens.byte_letters()], dtype=np.int64)
        self.specials = sorted((t["content"] for t in data.get("added_tokens", ())), key=len, reverse=True)

    def _file(self, keys: np.ndarray) -> None:
        """A hash table of pair to rank with open addressing, about one place in eight taken."""
        bits = int(8 * len(keys)).bit_length()
        self.shift, self.slots = np.uint64(64 - bits), np.full(1 << bits, -1, dtype=np.int64)
        self.slot_rank = np.full(1 << bits, NONE)
        left, at = np.arange(len(keys)), self._place(keys)
        while len(left):
            free = left[self.slots[at[left]] < 0]
            _, one = np.unique(at[free], return_index=True)
            put = free[one]
            self.slots[at[put]], self.slot_rank[at[put]] = keys[put], put
            left = np.setdiff1d(left, put, assume_unique=True)
            at[left] = (at[left] + 1) & (len(self.slots) - 1)

    def _place(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def pair_ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = left * self.size + right
        at = self._place(keys)
        seen, out = self.slots[at], self.slot_rank[at]
        todo = np.flatnonzero((seen != keys) & (seen >= 0))
        out[(seen != keys) & (seen < 0)] = NONE
        while len(todo):
            at[todo] = (at[todo] + 1) & (len(self.slots) - 1)
            seen = self.slots[at[todo]]
            out[todo] = np.where(seen == keys[todo], self.slot_rank[at[todo]], NONE)
            todo = todo[(seen != keys[todo]) & (seen >= 0)]
        return out

    def count(self, pieces: Sequence[bytes]) -> np.ndarray:
        """Symbols left of each piece once no pair can be merged."""
        long = [i for i, p in enumerate(pieces) if len(p) >= LONG]
        if not long:
            return self._short(pieces)
        out = self._short([b"" if len(p) >= LONG else p for p in pieces])
        for i in long:
            out[i] = self._long(pieces[i])
        return out

    def _long(self, piece: bytes) -> int:
        """The same rounds for one sequence. Places are filed by the rank of the pair that begins there; a merge files
        anew only the two pairs beside it."""
        ids = self.first[np.frombuffer(piece, dtype=np.uint8)].copy()
        n = len(ids)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)  # n: none
        rank = np.append(self.pair_ranks(ids[:-1], ids[1:]), NONE)
        filed: dict[int, list[np.ndarray]] = {}
        todo: list[int] = []

        def file(at: np.ndarray) -> None:
            at = at[rank[at] < NONE]
            order = np.argsort(rank[at], kind="stable")
            at = at[order]
            ends = np.flatnonzero(np.r_[np.diff(rank[at]) != 0, True]) + 1 if len(at) else []
            begin = 0
            for end in ends:
                r = int(rank[at[begin]])
                if r not in filed:
                    filed[r] = []
                    heapq.heappush(todo, r)
                filed[r].append(at[begin:end])
                begin = end

        file(np.arange(n))
        left = n
        while todo:
            r = heapq.heappop(todo)
            hit = np.unique(np.concatenate(filed.pop(r)))
            hit = hit[rank[hit] == r]
            if not len(hit):
                continue
            run = np.r_[True, after[hit[:-1]] != hit[1:]]  # in a run like aaa, every second place from its start
            begin = np.maximum.accumulate(np.where(run, np.arange(len(hit)), 0))
            hit = hit[(np.arange(len(hit)) - begin) % 2 == 0]
            gone = after[hit]
            ids[hit] = self.made[r]
            after[hit] = after[gone]
            inner = after[hit] < n
            before[after[hit][inner]] = hit[inner]
            rank[gone] = NONE
            left -= len(hit)
            rank[hit] = NONE
            rank[hit[inner]] = self.pair_ranks(ids[hit[inner]], ids[after[hit[inner]]])
            prior = before[hit]
            prior = prior[prior >= 0]
            rank[prior] = self.pair_ranks(ids[prior], ids[after[prior]])
            file(np.unique(np.concatenate([hit, prior])))
        return left

    def _short(self, pieces: Sequence[bytes]) -> np.ndarray:
        """The rounds of all sequences side by side."""
        sizes = np.fromiter(map(len, pieces), dtype=np.int64, count=len(pieces))
        left = sizes.copy()
        ids = self.first[np.frombuffer(b"".join(pieces), dtype=np.uint8)]
        owner = np.repeat(np.arange(len(pieces)), sizes)
        while True:
            rank = np.full(len(ids), NONE)
            if len(ids) > 1:
                same = np.flatnonzero(owner[1:] == owner[:-1])
                rank[same] = self.pair_ranks(ids[same], ids[same + 1])
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]]) if len(ids) else np.empty(0, np.int64)
            if not len(starts):
                return left
            lengths = np.diff(np.r_[starts, len(ids)])
            lowest = np.minimum.reduceat(rank, starts)
            open_ = lowest < NONE
            left[owner[starts]] = lengths
            if not open_.any():
                return left
            keep = np.repeat(open_, lengths)
            ids, owner, rank = ids[keep], owner[keep], rank[keep]
            hit = np.flatnonzero(rank == np.repeat(lowest[open_], lengths[open_]))
            if len(hit) > 1:  # in a run like aaa, every second place from its start
                run = np.r_[True, (np.diff(hit) != 1) | (owner[hit[1:]] != owner[hit[:-1]])]
                begin = np.maximum.accumulate(np.where(run, np.arange(len(hit)), 0))
                hit = hit[(np.arange(len(hit)) - begin) % 2 == 0]
            ids[hit] = self.made[rank[hit]]
            gone = np.ones(len(ids), dtype=bool)
            gone[hit + 1] = False
            ids, owner = ids[gone], owner[gone]


@functools.cache
def _merges(path: str) -> Merges:
    return Merges(path)


class Counter:
    """Counts tokens of a slice of texts, special strings as one token each."""

    def __init__(self, path: str):
        self.merges = _merges(path)
        self.sums = pretokens.Texts(self._counts, sum)
        self.special = regex.compile("|".join(map(regex.escape, self.merges.specials))) if self.merges.specials else None

    def _counts(self, pieces: list[str]) -> list[int]:
        out, at = [], 0
        while at < len(pieces):
            size, end = 0, at
            while end < len(pieces) and (size < MERGE_BYTES or end == at):
                size += len(pieces[end])
                end += 1
            out += self.merges.count([p.encode() for p in pieces[at:end]]).tolist()
            at = end
        return out

    def __call__(self, texts: Sequence[str | None]) -> list[int]:
        parts, owner, total = [], [], [0] * len(texts)
        for i, text in enumerate(texts):
            own = [text or ""]
            if self.special and self.special.search(own[0]):
                total[i] = len(self.special.findall(own[0]))
                own = self.special.split(own[0])
            parts += own
            owner += [i] * len(own)
        for i, n in zip(owner, self.sums(parts)):
            total[i] += n
        return total


def count_tokens(docs: DataFrame, key: str = "doc_id", text: str = "text", path: str | None = None, limit: int = 1024) -> DataFrame:
    """One row a row of ``docs``: key, n_bytes (UTF-8), n_tokens, over_limit.

    A null text counts as empty (0 bytes, 0 tokens); a long text is counted whole; repeated rows repeat; an empty
    table gives no rows; other columns aren't read. A narrow map, so no key or source can be hot.
    """
    path = path or _tokenizer_assets.path("byte_bpe_50k.json")
    kind = docs.schema[key].dataType.simpleString()

    def counted(batches):
        count = Counter(path)
        for part, texts in common.slices(batches, "t"):
            n = count(texts)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x.encode()) if x else 0 for x in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())], names=["k", "n_bytes", "n_tokens", "over_limit"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(counted, f"k {kind}, n_bytes long, n_tokens long, over_limit boolean").withColumnRenamed("k", key)
