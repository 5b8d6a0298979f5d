"""SentencePiece BPE encoding and decoding by vectorised merge rounds.

A batch of texts is cut into words at places that no piece of the vocabulary crosses (checked when it is read), each
distinct word is kept once, and all of them are merged together on flat numpy arrays: each round finds the best pair of
every word by a segmented minimum over pair ranks, merges its leftmost occurrence in all words at once, and compacts
the arrays, until no word has a pair left. Equal scores go to the leftmost pair, as in the library. Words longer than
LONG symbols (unbroken runs) would need as many rounds as symbols; they are merged one by one with a heap, by the same
rule.

Defined results: null is the empty text, which has the end id alone; repeated rows get equal results; an empty table
gives an empty result; extra columns are ignored. A text may have any length: batches are cut by rows, and the words
of one text are handled as those of many.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import for_python, give_back

MARK = "▁"
LONG = 192
#: Symbols that one call of the merge rounds takes at most, so that memory stays bounded.
BLOCK = 1 << 18
#: Distinct words that a worker remembers.
REMEMBER = 1 << 18
#: Characters of texts that are encoded together.
GROUP = 1_000_000
_LATIN = "A-Za-zÀ-ÖØ-öø-ɏ"
_LETTER, _OTHER = f"[{_LATIN}]", rf"[^{_LATIN}{MARK}\n]"
#: Words end before a mark, at a line end, and after Latin letters that something else follows.
_WORD = re.compile(rf"\n|{MARK}*{_OTHER}*{_LETTER}+|{MARK}+{_OTHER}*|{_OTHER}+")


class Pieces:
    """The vocabulary of a BPE model with byte fallback and an identity normaliser."""

    def __init__(self, path: str):
        from sentencepiece import sentencepiece_model_pb2 as pb

        m = pb.ModelProto()
        with open(path, "rb") as f:
            m.ParseFromString(f.read())
        n, t = m.normalizer_spec, m.trainer_spec
        if t.model_type != t.BPE or n.precompiled_charsmap or n.remove_extra_whitespaces or not n.escape_whitespaces:
            raise ValueError("only BPE models with an identity normaliser that keeps white space")
        self.prefix = MARK if n.add_dummy_prefix else ""
        kinds = m.SentencePiece
        self.text = [p.piece for p in m.pieces]
        self.kind = [p.type for p in m.pieces]
        normal = {i for i, k in enumerate(self.kind) if k in (kinds.NORMAL, kinds.USER_DEFINED, kinds.UNUSED)}
        if any(self.kind[i] != kinds.NORMAL for i in normal):
            raise ValueError("user-defined and unused pieces are not supported")
        crosses = re.compile(rf"[^{MARK}]{MARK}|.\n|\n.|{_LETTER}[^{_LATIN}]", re.DOTALL)
        if any(crosses.search(self.text[i]) for i in normal):
            raise ValueError("a piece crosses a word boundary")
        self.ids = {self.text[i]: i for i in normal}
        self.unk = next(i for i, k in enumerate(self.kind) if k == kinds.UNKNOWN)
        self.eos = self.text.index("</s>")
        self.bytes = {int(p[3:5], 16): i for i, p in enumerate(self.text) if self.kind[i] == kinds.BYTE}
        self.byte_of = {i: b for b, i in self.bytes.items()}
        self.control = {i for i, k in enumerate(self.kind) if k == kinds.CONTROL}
        # Pieces of several characters: every way to make them of two pieces, or of a piece and a lone character.
        lone = {c for i in normal for c in self.text[i]}
        self.symbols = {s: i for s, i in self.ids.items()}
        spare = len(self.text)
        for c in sorted(lone):
            if c not in self.symbols:
                self.symbols[c] = spare
                spare += 1
        self.names = dict(zip(self.symbols.values(), self.symbols.keys(), strict=True))
        order = {s: r for r, s in enumerate(sorted({m.pieces[i].score for i in normal}, reverse=True))}
        self.other = spare  # a character of no piece: it never merges
        pairs = []
        for i in normal:
            p = self.text[i]
            for k in range(1, len(p)):
                a, b = self.symbols.get(p[:k]), self.symbols.get(p[k:])
                if a is not None and b is not None:
                    pairs.append((a << 32 | b, order[m.pieces[i].score], i))
        pairs.sort()
        self.keys = np.array([x[0] for x in pairs], np.int64)
        self.rank = np.array([x[1] for x in pairs], np.int64)
        self.made = np.array([x[2] for x in pairs], np.int64)
        #: Decimal text of the ids of each symbol; lone characters become byte ids.
        self.shown = [str(i) for i in range(len(self.text))]
        for i in range(len(self.text), spare):
            self.shown.append(self._fallback(self.names[i]))
        self.shown.append("")
        self.cache: dict[str, str] = {}

    def _fallback(self, c: str) -> str:
        """Ids of a character that is no piece."""
        return " ".join(str(self.bytes[b]) for b in c.encode("utf-8", "replace")) if self.bytes else str(self.unk)

    # -- merging

    def merge_all(self, words: list[str]) -> list[str]:
        """The ids of each word as decimal text, by rounds over all words at once."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        out: list[str] = []
        cuts = [0, *(np.flatnonzero(np.diff(np.cumsum(np.minimum(sizes, LONG)) // BLOCK)) + 1).tolist(), len(words)]
        for a, b in zip(cuts, cuts[1:]):
            if a == b:
                continue
            long = np.flatnonzero(sizes[a:b] > LONG) + a
            if not len(long):
                out += self._rounds(words[a:b])
                continue
            short = [k for k in range(a, b) if sizes[k] <= LONG]
            got = dict(zip(short, self._rounds([words[k] for k in short]) if short else [], strict=True))
            got |= {k: self.merge_long(words[k]) for k in long.tolist()}
            out += [got[k] for k in range(a, b)]
        return out

    def _rounds(self, block: list[str]) -> list[str]:
        text = "".join(block)
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        kinds, back = np.unique(points, return_inverse=True)
        sym = np.array([self.symbols.get(chr(c), self.other) for c in kinds], np.int64)[back]
        word = np.repeat(np.arange(len(block)), [len(w) for w in block])
        where = np.arange(len(sym))  # of a symbol's first character, to find lone characters again
        live_sym, live_word, live_at = sym, word, where
        done: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        none = np.iinfo(np.int64).max
        found = np.searchsorted
        rank = np.full(len(sym), none)
        made = np.zeros(len(sym), np.int64)

        def look(left: np.ndarray) -> None:
            """Rank of the pair that begins at each of these places."""
            nxt = np.minimum(left + 1, len(live_sym) - 1)
            key = live_sym[left] << 32 | live_sym[nxt]
            at = np.minimum(found(self.keys, key), len(self.keys) - 1)
            ok = (self.keys[at] == key) & (nxt > left) & (live_word[nxt] == live_word[left])
            rank[left] = np.where(ok, self.rank[at], none)
            made[left] = self.made[at]

        look(np.arange(len(sym)))
        while len(live_sym):
            start = np.flatnonzero(np.r_[True, live_word[1:] != live_word[:-1]])
            length = np.diff(np.r_[start, len(live_sym)])
            best = np.minimum.reduceat(rank, start)
            each = np.repeat(best, length)
            candidates = np.flatnonzero((rank == each) & (each != none))
            if len(candidates) < 1 or (best == none).mean() > 0.25:  # take finished words out
                over = np.repeat(best == none, length)
                done.append((live_word[over], live_sym[over], live_at[over]))
                keep = ~over
                live_sym, live_word, live_at, rank, made = live_sym[keep], live_word[keep], live_at[keep], rank[keep], made[keep]
                if not len(live_sym):
                    break
                continue
            left = candidates[np.r_[True, live_word[candidates[1:]] != live_word[candidates[:-1]]]]
            live_sym[left] = made[left]
            keep = np.ones(len(live_sym), bool)
            keep[left + 1] = False
            place = np.cumsum(keep) - 1
            live_sym, live_word, live_at, rank, made = live_sym[keep], live_word[keep], live_at[keep], rank[keep], made[keep]
            again = place[left]
            look(again)
            look(again[again > 0] - 1)
        w, s, a = (np.concatenate(x) for x in zip(*done, strict=True)) if done else (np.empty(0, np.int64),) * 3
        o = np.argsort(w, kind="stable")
        w, s, a = w[o], s[o], a[o]
        cuts = np.searchsorted(w, np.arange(len(block) + 1))
        shown = [self.shown[x] for x in s.tolist()]
        for i in np.flatnonzero(s == self.other).tolist():
            shown[i] = self._fallback(text[a[i]])
        ends = cuts.tolist()
        return [" ".join(shown[x:y]) for x, y in zip(ends, ends[1:])]

    def merge_long(self, word: str) -> str:
        """One long word: a heap of pairs by rank, then place."""
        n = len(word)
        sym = [self.symbols.get(c, self.other) for c in word]
        nxt, prv = [*range(1, n), -1], [-1, *range(n - 1)]
        heap = []

        def push(i: int) -> None:
            j = nxt[i]
            if j >= 0:
                key = sym[i] << 32 | sym[j]
                at = int(np.searchsorted(self.keys, key))
                if at < len(self.keys) and self.keys[at] == key:
                    heapq.heappush(heap, (int(self.rank[at]), i, sym[i], j, sym[j], int(self.made[at])))

        for i in range(n - 1):
            push(i)
        while heap:
            _, i, a, j, b, to = heapq.heappop(heap)
            if sym[i] != a or nxt[i] != j or sym[j] != b:
                continue
            sym[i], sym[j] = to, -1
            nxt[i] = nxt[j]
            if nxt[i] >= 0:
                prv[nxt[i]] = i
                push(i)
            if prv[i] >= 0:
                push(prv[i])
        return " ".join([self._fallback(word[i]) if sym[i] == self.other else self.shown[sym[i]] for i in range(n) if sym[i] >= 0])

    # -- texts

    def _rendered(self, words: list[str]) -> dict[str, str]:
        """The ids of each word as decimal text, remembered."""
        new = list(set(words).difference(self.cache))
        if new:
            if len(self.cache) + len(new) > REMEMBER:
                self.cache = {}
                new = list(set(words))
            self.cache.update(zip(new, self.merge_all(new), strict=True))
        return self.cache

    def words(self, text: str) -> list[str]:
        return _WORD.findall((self.prefix + text).replace(" ", MARK)) if text else []

    def encode(self, text: str) -> list[int]:
        """All ids of a text, the end id included."""
        cut = self.words(text)
        known = self._rendered(cut)
        return [int(i) for w in cut for i in known[w].split()] + [self.eos]

    def encode_text(self, texts: list[str]) -> Iterator[tuple[int, str]]:
        """(number of ids, ids as decimal text) of each text. Texts are taken together until they hold GROUP characters."""
        group: list[list[str]] = []
        size = 0
        for t in texts:
            if group and size + len(t) > GROUP:
                yield from self._group(group)
                group, size = [], 0
            group.append(self.words(t))
            size += len(t)
        yield from self._group(group)

    def _group(self, group: list[list[str]]) -> Iterator[tuple[int, str]]:
        self._rendered([w for cut in group for w in cut])
        known = self.cache
        for cut in group:
            ids = " ".join([*[known[w] for w in cut], str(self.eos)])
            yield ids.count(" ") + 1, ids

    @lru_cache(maxsize=1)  # noqa: B019
    def _render_table(self) -> list[bytes]:
        table = []
        for i, p in enumerate(self.text):
            if i in self.byte_of:
                table.append(bytes([self.byte_of[i]]))
            elif i in self.control:
                table.append(b"")
            else:
                table.append(p.replace(MARK, " ").encode())
        table[self.unk] = " ⁇ ".encode()
        return table

    def decode(self, ids: list[int]) -> str:
        """The text of ids: byte pieces joined to characters, marks to spaces, the added first space dropped."""
        table = self._render_table()
        raw = b"".join([table[i] for i in ids])
        first = next((i for i in ids if i not in self.control), None)
        if self.prefix and first is not None and self.text[first].startswith(MARK):
            raw = raw[1:]
        return raw.decode("utf-8", "replace")


@lru_cache(maxsize=2)
def pieces(path: str) -> Pieces:
    return Pieces(path)


def _local(path: str) -> str:
    """The model file on this machine: a name of the public tokenizer files, or a path."""
    if "/" in path:
        return path
    from boxcrack import _tokenizer_assets

    return _tokenizer_assets.path(path)


def _texts(batch: pd.Series) -> list[str]:
    return ["" if t is None else t for t in batch]


def digests(docs: DataFrame, model: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of each document."""

    @F.pandas_udf("n_tokens bigint, ids_sha256 string, decoded_sha256 string")
    def digest(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        m = pieces(_local(model))
        for b in batches:
            rows = []
            for n, ids in m.encode_text(_texts(b)):
                back = m.decode(list(map(int, ids.split())))
                rows.append((n, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(back.encode("utf-8", "replace")).hexdigest()))
            yield pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256"])
        m.cache = {}
        give_back()

    return for_python(docs).select("doc_id", digest(docs["text"].cast("string")).alias("r")).select("doc_id", "r.*")


def encoded(docs: DataFrame, model: str) -> DataFrame:
    """(doc_id, ids array, n_tokens): the token ids themselves, for training files."""

    @F.pandas_udf("ids array<int>, n_tokens bigint")
    def encode(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        m = pieces(_local(model))
        for b in batches:
            ids = [list(map(int, x.split())) for _, x in m.encode_text(_texts(b))]
            yield pd.DataFrame({"ids": ids, "n_tokens": [len(x) for x in ids]})
        m.cache = {}
        give_back()

    return for_python(docs).select("doc_id", encode(docs["text"].cast("string")).alias("r")).select("doc_id", "r.*")


def decoded(tokens: DataFrame, model: str) -> DataFrame:
    """(doc_id, text) of rows (doc_id, ids array)."""

    @F.pandas_udf("string")
    def decode(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        m = pieces(_local(model))
        for b in batches:
            yield pd.Series([m.decode(list(map(int, x))) for x in b], dtype=object)

    return for_python(tokens).select("doc_id", decode("ids").alias("text"))
