"""Word-level BPE encoding and decoding by speculation and verification.

A word's tokens are guessed by greedy longest match, all new words at once. A guess is right exactly when every two neighbours are
compatible: replaying the merges of both from last to first, no merge across their border would have come earlier
than the next merge that consumes a symbol at the border. That test runs on arrays of pairs with numpy; only words
with an incompatible pair go through exact merging, which is in arrays as well. Words repeat, so a bounded cache keeps
their ids.
"""

from __future__ import annotations

import gc
import hashlib
import json
import re
from dataclasses import dataclass, field
from functools import cached_property
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from dagview.llm._common import claim, column_texts, env_path, map_texts, table

END = "\ue000"
NEVER = np.int64(1 << 40)
#: The rank of pairs that never merge; the number of symbols (a byte, or a byte that ends a word); words of up to LONG
#: symbols, which are all but a few, are guessed and merged many at once.
NO_RANK, SYMBOLS, LONG = (1 << 24) - 1, 512, 63
#: Texts of only these characters need no normalisation beyond lower case, and split at plain white space.
UNUSUAL = re.compile("[^\t\n\r\x20-\x7e\xa1-įı-ɏ]")


def byte_chars() -> dict[int, str]:
    """The usual printable stand-in for each byte."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    extra = iter(range(256, 512))
    return {b: chr(b) if b in keep else chr(next(extra)) for b in range(256)}


class Grid:
    """A sparse matrix whose rows are laid over each other in one array, so that many cells are read at once."""

    def __init__(self, rows: np.ndarray, cols: np.ndarray, values: np.ndarray, n_rows: int, n_cols: int, missing: int):
        order = np.lexsort((cols, rows))
        rows, cols, values = rows[order], cols[order], values[order]
        names, at, sizes = np.unique(rows, return_index=True, return_counts=True)
        self.missing = missing
        self.base = np.zeros(n_rows, np.int32)
        # No base is negative, as places begin behind the width of a row.
        used = np.ones(n_cols, bool)
        low = n_cols
        for i in np.argsort(-sizes, kind="stable").tolist():
            if sizes[i] == 1:
                break
            own = cols[at[i] : at[i] + sizes[i]]
            begin = low
            while True:
                if begin + n_cols + 1024 > len(used):
                    used = np.append(used, np.zeros(len(used) + 1024, bool))
                free = begin + np.flatnonzero(~used[begin : begin + 1024])
                fits = ~used[(free - own[0])[:, None] + own].any(1)
                if fits.any():
                    break
                begin += 1024
            self.base[names[i]] = free[fits.argmax()] - own[0]
            used[self.base[names[i]] + own] = True
            while used[low : low + 64].all():
                low += 64
        one = sizes == 1
        used = np.append(used, np.zeros(one.sum(), bool))
        self.base[names[one]] = np.flatnonzero(~used)[: one.sum()] - cols[at[one]]
        where = self.base[rows] + cols
        self.owner = np.full(self.base.max() + n_cols, -1, np.int32)
        self.value = np.full(len(self.owner), missing, np.int32)
        self.owner[where], self.value[where] = rows, values

    def get(self, rows: np.ndarray, cols: np.ndarray) -> np.ndarray:
        at = self.base[rows] + cols
        return np.where(self.owner[at] == rows, self.value[at], self.missing)


def ragged(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """The positions first[i], first[i] + 1, ... of all i, count[i] of each."""
    ends = np.cumsum(count)
    return np.repeat(first - ends + count, count) + np.arange(ends[-1] if len(ends) else 0)


@dataclass
class MergeTables:
    """Arrays describing a merge list; built once on the driver, sent to executors (their size is the vocabulary's)."""

    tokens: list[str]
    left: np.ndarray
    right: np.ndarray
    rank: np.ndarray
    pair_keys: np.ndarray
    pair_ranks: np.ndarray
    pair_ids: np.ndarray
    merges: Grid | None = None
    trie: Grid | None = None
    accepts: np.ndarray | None = None
    symbol_ids: np.ndarray | None = None
    spelled: dict[str, int] = field(default_factory=dict)
    guessable: dict[str, int] = field(default_factory=dict)
    longest: int = 1
    special: dict[str, int] = field(default_factory=dict)
    source: str = ""

    @classmethod
    def load(cls, name: str) -> MergeTables:
        text = open(env_path(name), encoding="utf-8").read()
        spec = json.loads(text)
        vocab: dict[str, int] = spec["model"]["vocab"]
        suffix = spec["model"].get("end_of_word_suffix") or ""
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        n = 1 + max([*vocab.values(), *special.values()])
        tokens = [""] * n
        for t, i in [*vocab.items(), *special.items()]:
            tokens[i] = t
        left, right = np.full(n, -1, np.int64), np.full(n, -1, np.int64)
        rank = np.full(n, -1, np.int64)
        spell: dict[int, str] = {}
        for c in byte_chars().values():
            for form, own in ((c, c), (c + suffix, c + END)):
                if form in vocab:
                    spell[vocab[form]] = own
        pairs = []
        for r, m in enumerate(spec["model"]["merges"]):
            a, b = m if isinstance(m, list) else m.split(" ")
            i, j, k = vocab[a], vocab[b], vocab[a + b]
            left[k], right[k], rank[k] = i, j, r
            spell[k] = spell[i] + spell[j]
            pairs.append((i * n + j, r, k))
        pairs.sort()
        keys, ranks, ids = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        t = cls(tokens, left, right, rank, keys, ranks, ids, special=special, source=text)
        t.spelled = {s: i for i, s in spell.items()}
        t.guessable = {s: i for s, i in t.spelled.items() if t.merge_exactly(s) == [i]}
        t.longest = max(map(len, t.guessable))
        t.source = hashlib.sha256(text.encode()).hexdigest()
        t.merges = Grid(keys // n, keys % n, ranks, n, n, NO_RANK)
        t._plant()
        return t

    def _plant(self) -> None:
        """The guessable tokens as a trie over bytes, 256 more for a word's last byte; SYMBOLS ends a word."""
        codes = {c: b for b, c in byte_chars().items()}
        next_of: dict[tuple[int, int], int] = {}
        accepts = [-1]
        for s, i in self.guessable.items():
            path = [codes[c] for c in s.removesuffix(END)]
            if s.endswith(END):
                path[-1] += 256
            state = 0
            for b in path:
                state = next_of.setdefault((state, b), len(accepts))
                if state == len(accepts):
                    accepts.append(-1)
            accepts[state] = i
        edges = np.array([(a, b, c) for (a, b), c in next_of.items()], np.int64)
        self.trie = Grid(edges[:, 0], edges[:, 1], edges[:, 2], len(accepts), SYMBOLS + 1, -1)
        self.accepts = np.array(accepts, np.int32)
        self.symbol_ids = np.full(SYMBOLS + 1, -1, np.int32)
        for c, b in codes.items():
            self.symbol_ids[b], self.symbol_ids[b + 256] = self.spelled.get(c, -1), self.spelled.get(c + END, -1)

    def symbols(self, spelled: str) -> list[int]:
        body = [*spelled]
        if body[-1] == END:
            body[-2:] = [body[-2] + END]
        return [self.spelled[c] for c in body]

    def merge_exactly(self, spelled: str) -> list[int]:
        """Merging by rank, leftmost first among equals."""
        if not hasattr(self, "_pairs"):
            self._pairs = dict(zip(self.pair_keys.tolist(), self.pair_ranks.tolist(), strict=True))
            self._made = dict(zip(self.pair_ranks.tolist(), self.pair_ids.tolist(), strict=True))
        n, ids, rank_of, never = len(self.tokens), self.symbols(spelled), self._pairs.get, int(NEVER)
        ranks = [rank_of(a * n + b, never) for a, b in zip(ids, ids[1:], strict=False)]
        while ranks and (best := min(ranks)) != never:
            p = ranks.index(best)
            ids[p : p + 2] = [self._made[best]]
            del ranks[p]
            if p:
                ranks[p - 1] = rank_of(ids[p - 1] * n + ids[p], never)
            if p < len(ranks):
                ranks[p] = rank_of(ids[p] * n + ids[p + 1], never)
        return ids

    def guess(self, spelled: str) -> list[int]:
        """Greedy longest match over tokens that re-encode to themselves."""
        out, at, end, known = [], 0, len(spelled), self.guessable
        while at < end:
            for stop in range(min(end, at + self.longest), at, -1):
                t = known.get(spelled[at:stop])
                if t is not None:
                    out.append(t)
                    at = stop
                    break
            else:
                return []
        return out

    def guess_many(self, symbols: np.ndarray, starts: np.ndarray, out: np.ndarray) -> np.ndarray:
        """guess() for words that begin at starts: out has each token where it begins. Returns which words got stuck."""
        stuck = np.zeros(len(starts), bool)
        word, state = np.arange(len(starts)), np.zeros(len(starts), np.int64)
        begin, at = starts.copy(), starts.copy()
        token, stop = np.full(len(starts), -1), starts.copy()
        while len(word):
            state = self.trie.get(state, symbols[at])
            on = state >= 0
            at = at + on
            found = np.where(on, self.accepts[state], -1)
            hit = found >= 0
            token, stop = np.where(hit, found, token), np.where(hit, at, stop)
            done = ~on
            none = done & (token < 0)
            stuck[word[none]] = True
            told = done & ~none
            out[begin[told]] = token[told]
            begin, at = np.where(told, stop, begin), np.where(done, stop, at)
            token, state = np.where(done, -1, token), np.where(done, 0, state)
            gone = none | (told & (symbols[stop] == SYMBOLS))
            if gone.any():
                word, state, begin, at, token, stop = (x[~gone] for x in (word, state, begin, at, token, stop))
        return stuck

    def merge_many(self, symbols: np.ndarray, starts: np.ndarray, sizes: np.ndarray, out: np.ndarray) -> None:
        """merge_exactly() for words of up to LONG symbols: out has the tokens from each word's start on.

        A round merges the first of the lowest pairs of every word: rank and place are one number, so that it is a minimum.
        """
        order = np.argsort(sizes, kind="stable")
        for i in range(0, len(order), 8192):
            first, size = starts[order[i : i + 8192]], sizes[order[i : i + 8192]]
            width, n = int(size.max()), len(first)
            place = np.arange(width)[:, None]
            there = place < size
            ids = np.full((width + 1, n), -1, np.int32)
            ids[:-1][there] = self.symbol_ids[symbols[(first + place)[there]]]
            keys = np.full((width, n), (NO_RANK + 1) * 64, np.int32)
            both = there[1:]
            keys[:-1][both] = self.merges.get(ids[:-2][both], ids[1:-1][both]) * 64 + np.broadcast_to(place[:-1], both.shape)[both]
            after, before = np.repeat(np.arange(1, width + 2), n), np.repeat(np.arange(-1, width), n)
            after.reshape(width + 1, n)[:-1][place + 1 >= size] = width
            flat, lives, col = ids.ravel(), there.ravel(), np.arange(n)
            while len(col):
                best = keys.min(axis=0)
                go = best < NO_RANK * 64
                if 2 * go.sum() < len(col):
                    keys, col, best, go = np.ascontiguousarray(keys[:, go]), col[go], best[go], go[go]
                    if not len(col):
                        break
                k, own = len(col), np.flatnonzero(go)
                c, p, rank = col[own], (best[own] & 63).astype(np.int64), best[own] >> 6
                right = after[p * n + c]
                then, prior = after[right * n + c], before[p * n + c]
                flat[p * n + c] = self._by_rank[rank]
                lives[right * n + c] = False
                after[p * n + c], before[then * n + c] = then, p
                cells = keys.ravel()
                cells[right * k + own] = (NO_RANK + 1) * 64
                made = flat[p * n + c]
                # Beyond the last symbol is -1, which no pair has.
                cells[p * k + own] = np.where(then < width, self.merges.get(made, np.maximum(flat[then * n + c], 0)), NO_RANK) * 64 + p
                has = prior >= 0
                p, c, own, made, prior = p[has], c[has], own[has], made[has], prior[has]
                cells[prior * k + own] = self.merges.get(flat[prior * n + c], made) * 64 + prior
            out[ragged(first, there.sum(0))] = ids[:-1].T[there.T]

    @cached_property
    def _by_rank(self) -> np.ndarray:
        made = np.zeros(len(self.pair_ranks), np.int32)
        made[self.pair_ranks] = self.pair_ids
        return made

    def cross_rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        found = self.merges.get(a, b).astype(np.int64)
        return np.where(found == NO_RANK, NEVER, found)

    def compatible(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For each pair of tokens, whether merging never crosses their border."""
        good = np.ones(len(a), bool)
        live = np.arange(len(a))
        a, b, limit = a.copy(), b.copy(), np.full(len(a), NEVER)
        while len(live):
            bad = self.cross_rank(a, b) < limit
            good[live[bad]] = False
            ra, rb = self.rank[a], self.rank[b]
            go = ~bad & ((ra >= 0) | (rb >= 0))
            undo_b = rb >= ra
            limit = np.where(undo_b, rb + 1, ra)[go]
            a, b = np.where(undo_b, a, self.right[a])[go], np.where(undo_b, self.left[b], b)[go]
            live = live[go]
        return good


class WordCoder:
    """Encodes words of one vocabulary; keeps the ids of a bounded number of chunks (texts without white space)."""

    def __init__(self, tables: MergeTables, room: int = 200_000):
        import regex

        # Nothing here makes cycles, and collections would walk the caches again and again.
        gc.disable()
        self.t, self.room = tables, room
        self.to_char = byte_chars()
        self.from_char = {c: b for b, c in self.to_char.items()}
        self.pieces = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+|\n")
        self.tokens = pa.array(tables.tokens, pa.string())
        self.guessed = self.failed = 0
        self.special = regex.compile("(" + "|".join(map(regex.escape, tables.special)) + ")") if tables.special else None
        self._forget([])

    def _forget(self, kept: list[str]) -> None:
        """Empty the cache but for some chunks. Special tokens are in it always, marked by a line end."""
        special = np.array([*self.t.special.values()], np.int32)
        count, ids = np.ones(len(special), np.int64), special
        if kept:
            slots = self._find(kept)
            count = np.append(count, self.count[slots])
            ids = np.append(ids, self.ids[ragged(self.first[slots], self.count[slots])])
        self.slots = dict(zip([*("\n" + s for s in self.t.special), *kept], range(len(count)), strict=True))
        self.ids, self.count, self.first = ids, count, np.cumsum(count) - count
        self.met = np.zeros(len(count), bool)

    def encode_flat(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words one after the other, number of ids of each)."""
        t, n = self.t, len(self.t.tokens)
        if not words:
            return np.zeros(0, np.int32), np.zeros(0, np.int64)
        data = np.frombuffer(("\n".join(words) + "\n").encode(), np.uint8)
        ends = np.flatnonzero(data == 10)
        starts = np.append(0, ends[:-1] + 1)
        length = ends - starts
        symbols = data.astype(np.int64)
        symbols[ends - 1] += 256
        symbols[ends] = SYMBOLS
        out = np.full(len(data), -1, np.int32)
        wrong = np.zeros(len(words), bool)
        short = length <= LONG
        wrong[short] = t.guess_many(symbols, starts[short], out)
        spell = lambda i: "".join(map(self.to_char.__getitem__, words[i].encode())) + END
        for i in np.flatnonzero(~short).tolist():
            own = t.guess(spell(i))
            out[starts[i] : starts[i] + len(own)] = own
            wrong[i] = not own
        told = np.flatnonzero(out >= 0)
        token, owner = out[told].astype(np.int64), np.searchsorted(ends, told)
        near = owner[:-1] == owner[1:]
        keys, back = np.unique(token[:-1][near] * n + token[1:][near], return_inverse=True)
        wrong[owner[:-1][near][~t.compatible(keys // n, keys % n)[back]]] = True
        again = np.flatnonzero(wrong)
        out[ragged(starts[again], length[again])] = -1
        many = again[short[again]]
        t.merge_many(symbols, starts[many], length[many], out)
        for i in again[~short[again]].tolist():
            own = t.merge_exactly(spell(i))
            out[starts[i] : starts[i] + len(own)] = own
        self.guessed += len(words)
        self.failed += len(again)
        there = out >= 0
        return out[there], np.add.reduceat(there, starts, dtype=np.int64)

    def encode_words(self, words: list[str]) -> list[list[int]]:
        ids, sizes = self.encode_flat(words)
        return [x.tolist() for x in np.split(ids, np.cumsum(sizes)[:-1])] if words else []

    def learn(self, fresh: list[str]) -> None:
        """Put chunks that aren't there in the cache."""
        pieces = self.pieces.findall("\n".join(fresh) + "\n")
        words = dict.fromkeys(pieces)
        del words["\n"]
        ids, sizes = self.encode_flat([*words])
        number = dict(zip(words, range(len(words)), strict=True)) | {"\n": -1}
        at = np.fromiter(map(number.__getitem__, pieces), np.int64, len(pieces))
        inside = at >= 0
        own, chunk = at[inside], np.cumsum(~inside)[inside]
        count = np.bincount(chunk, sizes[own], len(fresh)).astype(np.int64)
        self.slots.update(zip(fresh, range(len(self.first), len(self.first) + len(fresh)), strict=True))
        self.first = np.append(self.first, len(self.ids) + np.cumsum(count) - count)
        self.count = np.append(self.count, count)
        self.met = np.append(self.met, np.zeros(len(fresh), bool))
        self.ids = np.append(self.ids, ids[ragged((np.cumsum(sizes) - sizes)[own], sizes[own])])

    def chunks_of(self, text: str, library) -> list[str]:
        """White-space-free pieces of the normalised text."""
        if UNUSUAL.search(text) is None:
            return text.lower().split()
        plain = library.normalizer.normalize_str(text)
        chars = self.from_char
        out = []
        for piece, _ in library.pre_tokenizer.pre_tokenize_str(plain):
            out.append(bytes(map(chars.__getitem__, piece)).decode())
        return out

    def encode_texts(self, texts: list[str], library) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after the other, number of ids of each)."""
        chunks: list[str] = []
        stops = [0]
        for t in texts:
            if self.special and any(x in t for x in self.t.special):
                for i, s in enumerate(self.special.split(t)):
                    chunks.extend(["\n" + s] if i % 2 else self.chunks_of(s, library))
            else:
                chunks.extend(self.chunks_of(t, library))
            stops.append(len(chunks))
        slots = self._find(chunks)
        missing = np.flatnonzero(slots < 0)
        self.met[slots[slots >= 0]] = True
        if len(missing):
            met = [*map(chunks.__getitem__, missing.tolist())]
            self.learn([*dict.fromkeys(met)])
            slots[missing] = self._find(met)
        count = self.count[slots]
        total = np.append(0, np.cumsum(count))[stops]
        ids = self.ids[ragged(self.first[slots], count)]
        if len(self.slots) > self.room:
            # Chunks that were met again since they were learnt, or since the last time, come again most.
            again = [c for c, m in zip(self.slots, self.met.tolist(), strict=True) if m and c[0] != "\n"]
            self._forget(again if 2 * len(again) < self.room else [])
        return ids, np.diff(total)

    def _find(self, chunks: list[str]) -> np.ndarray:
        return np.fromiter(map(self.slots.get, chunks, repeat(-1)), np.int64, len(chunks))

    def decode_texts(self, ids: np.ndarray, sizes: np.ndarray) -> pa.Array:
        """This vocabulary's file names no decoder: tokens are joined by spaces."""
        return pc.binary_join(pa.ListArray.from_arrays(offsets(sizes), self.tokens.take(pa.array(ids))), " ")


def offsets(sizes: np.ndarray, width: int = 1) -> pa.Array:
    return pa.array((np.append(0, np.cumsum(sizes)) * width).astype(np.int32))


_CODERS: dict[str, WordCoder] = {}
_LIBRARY: dict[str, object] = {}


def coder(tables: MergeTables) -> WordCoder:
    """One coder a Python worker, so that its cache lasts from batch to batch."""
    claim("bpe", _CODERS.clear)
    if tables.source not in _CODERS:
        _CODERS[tables.source] = WordCoder(tables)
    return _CODERS[tables.source]


def library(name: str):
    """The library's own normaliser and splitter, used for texts with unusual characters."""
    if name not in _LIBRARY:
        import tokenizers

        _LIBRARY[name] = tokenizers.Tokenizer.from_file(env_path(name))
    return _LIBRARY[name]


def encode_decode(docs: DataFrame, vocab: str = "word_bpe_49k.json", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids binary as little-endian uint32, decoded text) of every whole text.

    Null and empty texts give no ids and an empty decoding; ids may repeat or be null, other columns are ignored.
    An empty input gives an empty result. No shuffle: the tables are broadcast, their size is the vocabulary's.
    """
    shared = docs.sparkSession.sparkContext.broadcast(MergeTables.load(vocab))

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        c = coder(shared.value)
        ids, sizes = c.encode_texts(column_texts(batch, "text"), library(vocab))
        packed = pa.Array.from_buffers(pa.binary(), len(sizes), [None, offsets(sizes, 4).buffers()[1], pa.py_buffer(ids.astype("<u4"))])
        return pa.RecordBatch.from_arrays([batch.column("id"), packed, c.decode_texts(ids, sizes)], ["id", "ids", "decoded"])

    kind = dict(docs.dtypes)[id_col]
    return map_texts(docs.selectExpr(f"`{id_col}` AS id", f"`{text_col}` AS text"), fn, f"id {kind}, ids binary, decoded string").withColumnRenamed("id", id_col)


def digests(docs: DataFrame, vocab: str = "word_bpe_49k.json") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: the digests of encode_decode()'s outputs, taken by Spark itself."""
    return encode_decode(docs, vocab).selectExpr(
        "doc_id", "CAST(octet_length(ids) / 4 AS bigint) AS n_tokens", "sha2(ids, 256) AS ids_sha256", "sha2(CAST(decoded AS binary), 256) AS decoded_sha256"
    )


def encoded(docs: DataFrame, vocab: str = "word_bpe_49k.json") -> DataFrame:
    """docs with n_tokens, ids (array<int>), ids_sha256 and decoded_sha256, which replace columns of these names.

    Null texts stay null and have no ids; rows are neither joined nor told apart by doc_id.
    """
    from pyspark.sql.types import StructType

    added = ("n_tokens", "ids", "ids_sha256", "decoded_sha256")
    own = docs.drop(*added)
    at = own.columns.index("text")
    shared = docs.sparkSession.sparkContext.broadcast(MergeTables.load(vocab))
    schema = StructType([*own.schema.fields, *StructType.fromDDL("n_tokens long, ids array<int>, ids_sha256 string, decoded_sha256 string").fields])

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        c = coder(shared.value)
        ids, sizes = c.encode_texts([t or "" for t in batch.column(at).to_pylist()], library(vocab))
        lists = pa.ListArray.from_arrays(offsets(sizes), pa.array(ids))
        parts = np.split(ids.astype("<u4"), np.cumsum(sizes)[:-1])
        marks = [[hashlib.sha256(x).hexdigest() for x in col] for col in (parts, c.decode_texts(ids, sizes).cast(pa.binary()).to_pylist())]
        return pa.RecordBatch.from_arrays([*batch.columns, pa.array(sizes), lists, *[pa.array(m, pa.string()) for m in marks]], [*batch.schema.names, *added])

    return map_texts(own, fn, schema)


def op3_bpe_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
