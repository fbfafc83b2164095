"""Byte-level BPE by speculation and verification.

Encoding a word: greedy longest match proposes tokens; a proposal is right if and only if each token is
what BPE makes of its own bytes and every adjacent pair is compatible, that is, no merge across the
seam comes before the merges that consume the tokens at the seam. The pairs of all new words of a batch are tested
together with arrays; only words with a failing pair go through exact merging. Words are remembered in
a memo of bounded size, which is speed only: two generations, so that words in use outlive a full memo.

Decoding joins the tokens' bytes and reads them as UTF-8.

Cases: null counts as empty and gives no tokens. The special token's string in a text gives its id, as
the public library does. Texts of any length are encoded whole; rows repeat as they are. An empty table
gives an empty result. Columns other than id and text are ignored.
"""

from __future__ import annotations

import hashlib
import json
from functools import lru_cache
from itertools import chain

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The split pattern of byte-level BPE vocabularies; white space is Unicode's.
SPACE = r"\t-\r \x85\xa0  -     　"
WORDS = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{SPACE}\p{{L}}\p{{N}}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")
SEAM = regex.compile(rf"(?<=[^{SPACE}])(?=[{SPACE}])")
MEMO_ROWS = 250_000  # of a generation
FOREVER = np.int64(1 << 40)
FOREVER_INT = 1 << 62
PIECE = 1 << 20
SLICE = 512  # rows encoded and returned at once


def default_path() -> str:
    from imprecise_trends import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in vocabulary files."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(other)}


class ByteBpe:
    """Tables of one vocabulary file and the memo of words."""

    def __init__(self, data: bytes, memo_rows: int = MEMO_ROWS):
        spec = json.loads(data)
        letter = _byte_letters()
        vocab, model = spec["model"]["vocab"], spec["model"]
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", []) if t.get("special")}
        n = max([*vocab.values(), *self.special.values()]) + 1
        self.token_bytes: list[bytes] = [b""] * n
        for s, i in vocab.items():
            if s not in self.special:
                self.token_bytes[i] = bytes(letter[c] for c in s)
        for s, i in self.special.items():
            self.token_bytes[i] = s.encode()
        self.token_len = np.array([len(b) for b in self.token_bytes], dtype=np.int64)
        self.left = np.full(n, -1, dtype=np.int64)
        self.right = np.full(n, -1, dtype=np.int64)
        self.born = np.full(n, -1, dtype=np.int64)  # rank of the merge that makes a token; -1 for bytes
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        pairs, ranks = [], []
        for k, m in enumerate(model["merges"]):
            a, b = m.split(" ") if isinstance(m, str) else m
            i, j, whole = vocab[a], vocab[b], vocab[a + b]
            self.rank.setdefault((i, j), (k, whole))
            if self.born[whole] < 0:
                self.born[whole], self.left[whole], self.right[whole] = k, i, j
            pairs.append(i << 32 | j)
            ranks.append(k)
        self.packed = {a << 32 | b: k << 32 | w for (a, b), (k, w) in self.rank.items()}  # pair: rank and token made
        order = np.argsort(np.array(pairs, dtype=np.int64), kind="stable")
        self.pair_keys, self.pair_ranks = np.array(pairs, dtype=np.int64)[order], np.array(ranks, dtype=np.int64)[order]
        self.byte_id = [0] * 256
        for i, b in enumerate(self.token_bytes):
            if len(b) == 1 and i not in self.special.values():
                self.byte_id[b[0]] = i
        own = {b: i for i, b in enumerate(self.token_bytes) if b and i not in self.special.values()}
        # only tokens that BPE makes of their own bytes may be proposed
        self.greedy = {b: i for b, i in own.items() if len(b) == 1 or self.merged(b) == [i]}
        self.reach: dict[bytes, int] = {}  # longest proposal by its first three bytes
        for b in self.greedy:
            if len(b) > 2:
                self.reach[b[:3]] = max(len(b), self.reach.get(b[:3], 0))
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.memo_rows = memo_rows
        self.checked = self.failed = 0
        self.stop = regex.compile("|".join(regex.escape(s) for s in self.special)) if self.special else None

    def merged(self, word: bytes) -> list[int]:
        """Exact merging: the pair of least rank first, leftmost among equals."""
        ids = [self.byte_id[b] for b in word]
        if len(ids) <= 400:
            get = self.packed.get
            due = [get(x << 32 | y, FOREVER_INT) for x, y in zip(ids, ids[1:], strict=False)]
            while due and (best := min(due)) < FOREVER_INT:
                k = due.index(best)
                ids[k] = best & 0xFFFFFFFF
                del ids[k + 1], due[k]
                if k:
                    due[k - 1] = get(ids[k - 1] << 32 | ids[k], FOREVER_INT)
                if k < len(due):
                    due[k] = get(ids[k] << 32 | ids[k + 1], FOREVER_INT)
            return ids
        rank, none = self.rank, (FOREVER_INT, -1)
        import heapq  # long words: a queue of pairs, so that length costs n log n

        after, before, live = [*range(1, len(ids)), -1], [*range(-1, len(ids) - 1)], [True] * len(ids)
        queue = [(*rank[p], k) for k, p in enumerate(zip(ids, ids[1:], strict=False)) if p in rank]
        queue = [(r, k, w) for r, w, k in queue]
        heapq.heapify(queue)
        while queue:
            r, k, w = heapq.heappop(queue)
            nxt = after[k]
            if not live[k] or nxt < 0 or rank.get((ids[k], ids[nxt]), none) != (r, w):
                continue
            ids[k], live[nxt], after[k] = w, False, after[nxt]
            if after[k] >= 0:
                before[after[k]] = k
            for x, y in ((before[k], k), (k, after[k])):
                if x >= 0 and y >= 0 and (got := rank.get((ids[x], ids[y]))):
                    heapq.heappush(queue, (got[0], x, got[1]))
        return [i for i, x in zip(ids, live, strict=True) if x]

    def proposed(self, word: bytes) -> list[int]:
        """Greedy longest match."""
        out, at, n, greedy, reach = [], 0, len(word), self.greedy, self.reach
        while at < n:
            end = min(n, at + reach.get(word[at : at + 3], 2))
            while (got := greedy.get(word[at:end])) is None:
                end -= 1
            out.append(got)
            at = end
        return out

    def compatible(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For each pair of tokens, whether BPE leaves the seam between them alone.

        Walks back in time from the whole tokens: at each step the later-born side is split, and the pair
        that stood at the seam until then must not have a merge that would have come first. Of equal
        ranks the leftmost merge comes first, so the seam loses a tie to the left token only.
        """
        good = np.ones(len(a), dtype=bool)
        on = np.arange(len(a))
        x, y, until, tie = a.astype(np.int64), b.astype(np.int64), np.full(len(a), FOREVER), np.zeros(len(a), dtype=bool)
        while len(on):
            key = x << 32 | y
            at = np.minimum(np.searchsorted(self.pair_keys, key), len(self.pair_keys) - 1)
            rank = np.where(self.pair_keys[at] == key, self.pair_ranks[at], FOREVER)
            bad = (rank < until) | (tie & (rank == until) & (rank < FOREVER))
            good[on[bad]] = False
            bx, by = self.born[x], self.born[y]
            go = ~bad & ((bx >= 0) | (by >= 0))
            # equal births can only be of equal tokens; then the right one was made later
            split_left = bx > by
            until = np.where(split_left, bx, by)[go]
            tie = ~split_left[go]
            x, y, on = np.where(split_left, self.right[x], x)[go], np.where(split_left, y, self.left[y])[go], on[go]
        return good

    def forget(self) -> None:
        self.memo, self.older = {}, {}

    def learn(self, words: list[str]) -> None:
        """Adds new words to the memo."""
        raw = [w.encode() for w in words]
        proposals = [self.proposed(w) for w in raw]
        lens = np.fromiter(map(len, proposals), dtype=np.int64, count=len(proposals))
        flat = np.fromiter(chain.from_iterable(proposals), dtype=np.int64, count=int(lens.sum()))
        owner = np.repeat(np.arange(len(words)), lens)
        seam = np.flatnonzero(owner[1:] == owner[:-1])
        keys, inverse = np.unique(flat[seam] << 32 | flat[seam + 1], return_inverse=True)
        good = self.compatible(keys >> 32, keys & 0xFFFFFFFF)
        failing = np.unique(owner[seam][~good[inverse]])
        self.checked += len(words)
        self.failed += len(failing)
        packed = flat.astype("<u4").tobytes()
        ends = (np.cumsum(lens) * 4).tolist()
        start = 0
        memo = self.memo
        for w, end in zip(words, ends, strict=True):
            memo[w] = packed[start:end]
            start = end
        for k in failing.tolist():
            memo[words[k]] = np.array(self.merged(raw[k]), dtype="<u4").tobytes()

    def _pieces(self, text: str):
        """Parts of a text that can be encoded one by one, and special tokens' ids. A part ends where white
        space follows other characters, which always bounds a word."""
        if self.stop and any(x in text for x in self.special):
            at = 0
            for m in self.stop.finditer(text):
                yield from self._pieces_plain(text[at : m.start()])
                yield self.special[m[0]]
                at = m.end()
            text = text[at:]
        yield from self._pieces_plain(text)

    def _pieces_plain(self, text: str):
        while len(text) > 2 * PIECE and (m := SEAM.search(text, PIECE)):
            yield text[: m.start()]
            text = text[m.start() :]
        yield text

    def encode_many(self, texts):
        """The ids of each text as little-endian unsigned 32-bit integers. New words are learnt a megabyte of text at a time."""
        held, size = [], 0

        def flush():  # noqa: ANN202
            words = {w for _, parts in held for p in parts if type(p) is list for w in p}
            new = [w for w in words if w not in self.memo]
            if len(self.memo) + len(new) > self.memo_rows:
                self.older, self.memo = self.memo, {}
                new = words
            memo, older = self.memo, self.older
            memo.update((w, older[w]) for w in new if w in older)
            self.learn([w for w in new if w not in memo])
            parts_of: dict[int, list[bytes]] = {}
            for k, parts in held:
                parts_of.setdefault(k, []).extend(b"".join(map(memo.__getitem__, p)) if type(p) is list else p for p in parts)
            return parts_of

        done: list[bytes] = []
        for text in texts:
            k, parts = len(done), []
            done.append(b"")
            for p in self._pieces(text) if text else ():
                if type(p) is int:
                    parts.append(np.array([p], dtype="<u4").tobytes())
                else:
                    parts.append(WORDS.findall(p))
                    size += len(p)
                if size >= PIECE:
                    held.append((k, parts))
                    for j, got in flush().items():
                        done[j] += b"".join(got)
                    held, size, parts = [], 0, []
            held.append((k, parts))
        for j, got in flush().items():
            done[j] += b"".join(got)
        return done

    def encode(self, text: str | None) -> bytes:
        return self.encode_many([text])[0]

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.token_bytes.__getitem__, np.frombuffer(ids, dtype="<u4").tolist())).decode("utf-8", errors="replace")


@lru_cache(maxsize=2)
def coder(data: bytes) -> ByteBpe:
    """One coder a worker process."""
    return ByteBpe(data)


def read_vocabulary(path: str | None = None) -> bytes:
    with open(path or default_path(), "rb") as f:
        return f.read()


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, keep_ids: bool = True, keep_decoded: bool = True) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256[, ids][, decoded]): whole texts encoded, and decoded again.

    ids are packed little-endian unsigned 32-bit integers. The vocabulary (1.5 MB, fixed) is broadcast.
    """
    sent = docs.sparkSession.sparkContext.broadcast(read_vocabulary(vocabulary))
    schema = f"`{id_col}` {docs.schema[id_col].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * keep_ids + ", decoded string" * keep_decoded

    def run(batches):
        import pyarrow as pa

        bpe = coder(sent.value)
        types = {"n_tokens": pa.int64(), "ids_sha256": pa.string(), "decoded_sha256": pa.string(), "ids": pa.binary(), "decoded": pa.string()}
        names = [*list(types)[:3], *["ids"][:keep_ids], *["decoded"][:keep_decoded]]
        for batch in batches:  # ids stay as Arrow has them
            for at in range(0, batch.num_rows, SLICE):
                part, rows = batch.slice(at, SLICE), []
                for ids in bpe.encode_many(part.column("text").to_pylist()):
                    back = bpe.decode(ids)
                    row = (len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(back.encode()).hexdigest())
                    rows.append((*row, *[ids][:keep_ids], *[back][:keep_decoded]))
                yield pa.RecordBatch.from_arrays([part.column("id"), *(pa.array(x, type=types[n]) for n, x in zip(names, zip(*rows, strict=True), strict=True))], names=[id_col, *names])
        bpe.forget()

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, schema)


QUERY = "op9_speculative_bpe"


def query(spark, sf_dir):
    return encode(spark.read.parquet(f"{sf_dir}/documents.parquet"), keep_ids=False, keep_decoded=False)
