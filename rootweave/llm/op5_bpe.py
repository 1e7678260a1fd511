"""BPE encoding and decoding by a bounded-lookahead streaming transducer.

A sequence of tokens is the encoding of its bytes exactly when every two
neighbours are: encoding the bytes of both gives just the two. So the encoding of
a prefix is known by its last token, and a token is final once every way to go on
from the current window leads through it. The sufficient lookahead follows from the
merge list: no merge makes a token of more than `Merges.lookahead` bytes, so whatever
comes, a token ends within the last so many bytes; tokens before the nearest common
ancestor of those positions are stable and emitted. What isn't stable yet is bounded
by the list as well (`Merges.most_open`), and so is the window.

A text is taken in blocks of `BLOCK` characters that end where a pre-token begins; a
pre-token of more bytes than the lookahead goes through the window. Shorter ones are
settled at once by a search for the one compatible path, and kept in bounded caches.
Digests of ids and of the decoded text are fed block by block, so beside its text a
row takes constant memory (the list of ids is only made if it is asked for). Rows are
taken and returned in pieces of `PIECE` bytes of text, and where memory is short the
caches end with their task: workers outlive it, and hold only the merge list then.

Inputs: null texts count as empty (no tokens); any length is encoded whole; rows
are independent, so ties, repeats and other columns don't matter; an empty table
gives an empty table. Lone surrogates can't occur in Spark strings.
"""

from __future__ import annotations

import codecs
import hashlib
import json
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain, islice

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..sources.tables import table, workers
from .textblocks import pieces, trim

#: How the byte-level scheme cuts a text before merging (fixed value of the vocabulary file's format).
PRETOKEN = regex.compile(r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+""")
#: A space before something else than white space always begins a pre-token.
CUT = regex.compile(r" (?=\S)")
SPACES = regex.compile(r" \s| $")
#: Characters of a text that are encoded at a time, and bytes of a long pre-token.
BLOCK, STEP = 1 << 16, 4096
#: Bytes of text whose rows are held, with all their ids, at a time.
PIECE = 1 << 20
#: Entries of the caches of a Python worker: of words (about 200 bytes each), where memory is short and where there is room, and of neighbours.
CACHE, ROOMY, PAIRS = 40_000, 240_000, 400_000


def vocabulary_path() -> str:
    from rootweave import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in byte-level vocabulary files."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


def check_format(spec: dict) -> None:
    """Refuse vocabulary files that would need another way to cut or to change texts."""
    cut = spec.get("pre_tokenizer") or {}
    if spec.get("normalizer") or spec["model"].get("type", "BPE") != "BPE" or cut.get("type") != "ByteLevel" or cut.get("add_prefix_space") or not cut.get("use_regex", True):
        raise ValueError("not a byte-level BPE vocabulary without a normalizer and a prefix space")


#: The lower half of a number that holds two.
ID = (1 << 32) - 1


class Merges:
    """The merge list of one vocabulary file, as a transducer."""

    def __init__(self, path: str, cache: int = CACHE):
        self.room = cache
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        check_format(spec)
        letters = byte_letters()
        raw = lambda s: bytes(letters[c] for c in s)
        self.special = {x["content"]: x["id"] for x in spec.get("added_tokens", [])}
        self.id = {raw(s): i for s, i in spec["model"]["vocab"].items() if s not in self.special}
        pairs = (m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"])
        self.rank: dict[int, int] = {}  # left token << 32 | right -> rank << 32 | product
        for r, (a, b) in enumerate(pairs):
            a, b = raw(a), raw(b)
            self.rank.setdefault(self.id[a] << 32 | self.id[b], r << 32 | self.id[a + b])
        n = 1 + max([*self.id.values(), *self.special.values()])
        self.bytes = [b""] * n
        for b, i in self.id.items():
            self.bytes[i] = b
        for s, i in self.special.items():
            self.bytes[i] = s.encode()
        self.texts = [str(i) for i in range(n)]
        #: The longest product of a merge: what lies further ahead can't touch the token that ends here.
        self.lookahead = max([1, *(len(self.bytes[made]) for made in map(ID.__and__, self.rank.values()))])
        #: Bytes that can be open at worst: a decision hangs on a chain of merges, each of which acts once.
        self.most_open = (len(self.rank) + 1) * self.lookahead
        self.single = [self.id[bytes([b])] for b in range(256)]
        self.fits: dict[int, bool] = {}  # first token << 32 | second
        whole = {b: i for b, i in self.id.items() if len(b) == 1 or self._merge(self._halves(b)) == [i]}
        self.whole = self.id if len(whole) == len(self.id) else whole
        sizes: dict[bytes, set[int]] = {}
        for b in whole:
            sizes.setdefault(b[:3], set()).add(len(b))
        for b, own in sizes.items():
            own.update(k for k in (1, 2) if k < len(b) and b[:k] in whole)
        #: Lengths of the tokens that can begin with these (at most three) bytes, longest first.
        self.sizes = {b: tuple(sorted(own, reverse=True)) for b, own in sizes.items()}
        tails: dict[bytes, set[int]] = {}
        for b in whole:
            tails.setdefault(b[-3:], set()).add(len(b))
        for b, own in tails.items():
            own.update(k for k in (1, 2) if k < len(b) and b[-k:] in whole)
        #: The same for the bytes they end with.
        self.tails = {b: tuple(sorted(own, reverse=True)) for b, own in tails.items()}
        self.cache: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}  # those of the last filling
        self.small: dict[str, list[int]] = {}
        self.special_cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None

    def forget(self) -> None:
        """Empty the caches."""
        for known in (self.cache, self.older, self.small, self.fits):
            known.clear()

    def _halves(self, b: bytes) -> list[int]:
        return [self.single[x] for x in b]

    def _merge(self, ids: list[int]) -> list[int]:
        """Apply the merges to a short sequence: defines which neighbours fit."""
        rank = self.rank
        while len(ids) > 1:
            best = min(((r, i) for i, (a, b) in enumerate(zip(ids, ids[1:], strict=False)) if (r := rank.get(a << 32 | b)) is not None), default=None)
            if best is None:
                break
            r, i = best
            ids[i : i + 2] = [r & ID]
        return ids

    def compatible(self, a: int, b: int) -> bool:
        known = self.fits.get(a << 32 | b)
        if known is None:
            if len(self.fits) >= PAIRS:
                self.fits.clear()
            known = self.fits[a << 32 | b] = self._merge(self._halves(self.bytes[a] + self.bytes[b])) == [a, b]
        return known

    def _sizes(self, b: bytes) -> tuple[int, ...]:
        """As `sizes`, for a beginning that no token of three bytes or more has."""
        own = tuple(k for k in (2, 1) if k <= len(b) and b[:k] in self.whole)
        if len(self.sizes) < 2 * self.room:
            self.sizes[b] = own
        return own

    def _tail(self, b: bytes) -> tuple[int, ...]:
        return tuple(k for k in (2, 1) if k <= len(b) and b[-k:] in self.whole)

    def settle(self, b: bytes) -> list[int]:
        """The one path of compatible tokens through bytes that fit in the window."""
        t = self.whole.get(b)
        if t is not None:
            return [t]
        n, whole, fits, sizes = len(b), self.whole, self.fits, self.sizes
        out: list[int] = []
        at, last, under = 0, None, n + 1  # under: at this position try shorter tokens only
        dead = set()  # positions from which no path goes on
        while True:
            head = b[at : at + 3]
            for size in sizes.get(head) or self._sizes(head):
                if size < under and (end := at + size) <= n and end not in dead and (t := whole.get(b[at:end])) is not None:
                    if last is None:
                        break
                    ok = fits.get(last << 32 | t)
                    if ok or (ok is None and self.compatible(last, t)):
                        break
            else:
                dead.add(at)
                under = len(self.bytes[out.pop()])
                at -= under
                last = out[-1] if out else None
                continue
            out.append(t)
            if end == n:
                return out
            at, last, under = end, t, n + 1

    def stream(self, blocks: Iterator[bytes]) -> Iterator[int]:
        """Tokens of one pre-token that comes in blocks; holds a window of bytes only."""
        window, base = bytearray(), 0  # base: position of the window's first byte
        last: dict[int, int] = {}  # position -> last token of the encoding of what ends there
        end, done = 0, 0
        for block in blocks:
            window += block
            while end < base + len(window):
                end += 1
                tail = bytes(window[max(0, end - base - 3) : end - base])
                for size in self.tails.get(tail) or self._tail(tail):
                    if end - size < base:
                        continue
                    t = self.whole.get(bytes(window[end - size - base : end - base]))
                    if t is not None and (end == size or (p := last.get(end - size)) is not None and self.compatible(p, t)):
                        last[end] = t
                        break
            path = self._stable(last, end, done)
            for t in path:
                yield t
                done += len(self.bytes[t])
            keep = min(done, end - self.lookahead)
            if len(window) > self.most_open + len(block) + self.lookahead:
                raise AssertionError("more bytes are open than the merge list allows")
            if keep > base:
                for p in range(base, keep):
                    last.pop(p, None)
                del window[: keep - base]
                base = keep
        yield from self._back(last, end, done)

    def _back(self, last: dict[int, int], end: int, done: int) -> list[int]:
        out = []
        while end > done:
            out.append(last[end])
            end -= len(self.bytes[last[end]])
        return out[::-1]

    def _stable(self, last: dict[int, int], end: int, done: int) -> list[int]:
        """Tokens after `done` that all positions of the window have in common."""
        heads = {p for p in range(max(done, end - self.lookahead), end + 1) if p in last or p == done}
        while len(heads) > 1:
            far = max(heads)
            heads.remove(far)
            heads.add(max(done, far - len(self.bytes[last[far]])))
        return self._back(last, heads.pop(), done)

    def word(self, s: str) -> tuple[int, ...]:
        """Tokens of a stretch that begins where a pre-token begins and ends where one ends."""
        known = self.cache.get(s) or self.older.pop(s, None)
        if known is None:
            out: list[int] = []
            words = PRETOKEN.findall(s)
            for w in words:
                ids = self.small.get(w)
                if ids is None:
                    b = w.encode()
                    if len(b) <= self.lookahead:
                        ids = self.settle(b)
                        if len(words) > 1:  # else the stretch itself is kept
                            if len(self.small) >= self.room:
                                self.small.clear()
                            self.small[w] = ids
                    else:
                        ids = self.stream(b[i : i + STEP] for i in range(0, len(b), STEP))
                out += ids
            known = tuple(out)
        if len(s) <= 64:
            if len(self.cache) >= self.room:
                self.older = dict(self.cache)
                self.cache.clear()
            self.cache[s] = known
        return known

    def encode(self, text: str, special: bool = True) -> list[int]:
        """Ids of the text; without special, texts that spell special tokens are ordinary ones."""
        return list(chain.from_iterable(self.blocks(text, special)))

    def blocks(self, text: str, special: bool = True) -> Iterator[list[int]]:
        """The ids of a text, some at a time."""
        if special and self.special_cut is not None and any(s in text for s in self.special):
            for x in self.special_cut.split(text):
                yield from [[self.special[x]]] if x in self.special else self.blocks(x, False)
            return
        at = 0
        while at < len(text):
            cut = CUT.search(text, at + BLOCK) if len(text) > at + BLOCK else None
            end = cut.start() if cut else len(text)
            if end - at > 2 * BLOCK:  # a long way without a safe cut: one pre-token after the other
                end = yield from self._long(text, at, end)
            else:
                yield self._block(text[at:end])
            at = end

    def _long(self, text: str, at: int, end: int) -> Iterator[list[int]]:
        """The ids of text[at:end], which pre-tokens fill; long ones go through the window. Returns end."""
        out: list[int] = []
        for w in PRETOKEN.finditer(text, at, end) if end == len(text) else PRETOKEN.finditer(text[at:end]):
            if w.end() - w.start() <= self.lookahead:
                out += self.word(w[0])
            else:
                own = w.string
                for t in self.stream(own[i : min(i + STEP, w.end())].encode() for i in range(w.start(), w.end(), STEP)):
                    out.append(t)
                    if len(out) >= BLOCK:
                        yield out
                        out = []
            if len(out) >= BLOCK:
                yield out
                out = []
        yield out
        return end

    def _block(self, text: str) -> list[int]:
        first, *rest = CUT.split(text) if SPACES.search(text) else text.split(" ")
        cache, word = self.cache, self.word
        ids: list[int] = list(word(first)) if first else []
        for s in rest:
            s = " " + s
            ids += cache.get(s) or word(s)
        return ids

    def decode(self, ids: Iterable[int], block: int = 65_536) -> Iterator[str]:
        """Text of the ids, block by block; bytes that are cut by a block wait for the next."""
        machine = codecs.getincrementaldecoder("utf-8")("replace")
        todo = iter(ids)
        while part := list(islice(todo, block)):
            yield machine.decode(b"".join(map(self.bytes.__getitem__, part)))
        yield machine.decode(b"", True)


@lru_cache(maxsize=2)
def merges(path: str, cache: int = CACHE) -> Merges:
    return Merges(path, cache)


def encode_rows(path: str, with_ids: bool, cache: int = CACHE):
    """For mapInArrow: (..., text) rows in, the same rows with tokens and digests out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = merges(path, cache)
        for batch in (x for b in batches for x in pieces(iter([b]), b.schema.names[-1], PIECE)):
            text = batch.column(batch.num_columns - 1)
            counts, digests, back, flat, ends = [], [], [], [], [0]
            for value in text:
                n, own, theirs, machine = 0, hashlib.sha256(), hashlib.sha256(), codecs.getincrementaldecoder("utf-8")("replace")
                for ids in m.blocks(value.as_py() or ""):
                    if ids:
                        own.update(((n > 0) * "," + ",".join(map(m.texts.__getitem__, ids))).encode())
                        theirs.update(machine.decode(b"".join(map(m.bytes.__getitem__, ids))).encode())
                        n += len(ids)
                        if with_ids:
                            flat.append(np.array(ids, np.int32))
                theirs.update(machine.decode(b"", True).encode())
                counts.append(n)
                digests.append(own.hexdigest())
                back.append(theirs.hexdigest())
                ends.append(ends[-1] + n)
            cols = [*batch.columns[:-1], pa.array(counts, pa.int64()), pa.array(digests, pa.string()), pa.array(back, pa.string())]
            names = [*batch.schema.names[:-1], "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                cols.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(flat) if flat else [], pa.int32())))
                names.append("token_ids")
            yield pa.RecordBatch.from_arrays(cols, names)
        if cache <= CACHE:
            m.forget()
        trim()

    return run


def encode(docs: DataFrame, vocabulary: str | None = None, *, text: str = "text", keep: tuple[str, ...] = ("doc_id",), with_ids: bool = True, cache: int = CACHE) -> DataFrame:
    """Token ids of every whole text, with their count and digests of the ids and of the text decoded from them; cache: words that a worker keeps."""
    workers(docs.sparkSession)
    rows = docs.select(*keep, F.col(text).alias("__text"))
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    out = fields + ", n_tokens long, ids_sha256 string, decoded_sha256 string" + ", token_ids array<int>" * with_ids
    return rows.mapInArrow(encode_rows(vocabulary or vocabulary_path(), with_ids, cache), out)


def op5_bpe_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"), with_ids=False, cache=ROOMY)


QUERIES = {"op5_bpe_transducer": op5_bpe_transducer}
ORACLES: dict[str, str] = {}
