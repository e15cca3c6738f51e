"""Byte-pair encoding and decoding with a pair occurrence index.

A batch's words that were not met before in the task are encoded together. Their symbols stand in one array with
links to the left and right neighbour; an index maps the rank of each mergeable pair to all positions where the
pair occurs. Active ranks come off a heap in ascending order; each is merged at all its positions at once,
and the positions of the pairs that arise or vanish beside a merge go to or leave their lists. Within a word
that is the order of merges that the tokenizers library makes (lowest rank first, then leftmost). A
rank whose product can take part in a pair of lower rank is merged one occurrence a word at a time, so that the
lower rank gets its turn first.

Words met before come from a memory of bounded size. Texts are whole; a task holds one Arrow batch and the memory.

The vocabulary file is read on the driver and broadcast (its size does not depend on the data). Supported:
a normaliser of NFC, white-space replacement and lower case; a splitting pattern; byte-level symbols; a suffix
for word ends; added tokens, which are cut out of the raw text first. Other files raise ``ValueError``.

Defined cases: null or empty text gives no ids and decodes to an empty text; repeated rows give equal results;
extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

#: Fixed value: the white space of the library's patterns, as the inside of a character class.
WHITE = r"\t\n\x0b\x0c\r \x85\xa0  -     　"
def byte_symbols() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself, else the next one from 256 on."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in keep else chr(next(spare)) for b in range(256)]


def unicode_gap(text: str) -> tuple[dict[int, str], frozenset[str]]:
    """Where the library's Unicode tables differ from this Python's: its lower case of letters that this Python
    lacks, and characters that the ``regex`` module takes for letters or numbers and the library does not."""
    from tokenizers import Tokenizer

    library = Tokenizer.from_str(text)
    new = [c for c in regex.findall(r"[\p{L}\p{N}]", "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))) if unicodedata.category(c) == "Cn"]
    lower = {ord(c): low for c in new if (low := library.normalizer.normalize_str(c)) != c}
    marks = {c for c in new if len(library.pre_tokenizer.pre_tokenize_str("!" + c)) == 1}
    return lower, frozenset(marks)


def spans_of(codes: list[int]) -> str:
    """Code points as ranges for the inside of a character class."""
    out: list[list[int]] = []
    for c in sorted(codes or [0]):
        if out and out[-1][1] == c - 1:
            out[-1][1] = c
        else:
            out.append([c, c])
    return "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in out)


class Vocabulary:
    """What encoding needs from a tokenizer file."""

    def __init__(self, text: str):
        spec = json.loads(text)
        self.text_hash = hashlib.sha256(text.encode()).hexdigest()
        steps = spec["normalizer"]["normalizers"]
        cuts = spec["pre_tokenizer"]["pretokenizers"]
        model = spec["model"]
        self.lower, self.marks = unicode_gap(text)
        if (
            [s["type"] for s in steps] != ["NFC", "Replace", "Lowercase"]
            or [c["type"] for c in cuts] != ["Split", "ByteLevel"]
            or cuts[0]["behavior"] != "Removed"
            or not cuts[0]["invert"]
            or cuts[1]["use_regex"]
            or cuts[1]["add_prefix_space"]
            or model["type"] != "BPE"
            or not model["end_of_word_suffix"]
            or model["byte_fallback"]
            or spec["decoder"]
            or any(t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"] for t in spec["added_tokens"])
        ):
            raise ValueError("a tokenizer file of another kind")
        vocab, suffix = model["vocab"], model["end_of_word_suffix"]
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.size = max([*vocab.values(), *self.added.values()]) + 1
        self.tokens = [""] * self.size
        for s, i in [*vocab.items(), *self.added.items()]:
            self.tokens[i] = s
        self.pattern = cuts[0]["pattern"]["Regex"].replace(r"[^\s", f"[^{WHITE}")
        if r"\s" in self.pattern:
            raise ValueError("white space in another place of the pattern")
        symbols = byte_symbols()
        self.inner = np.array([vocab[c] for c in symbols], np.int64)
        self.last = np.array([vocab[c + suffix] for c in symbols], np.int64)
        merges = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        pairs = np.array([(vocab[a], vocab[b], vocab[a + b]) for a, b in merges], np.int64)
        keys = pairs[:, 0] * self.size + pairs[:, 1]
        order = np.argsort(keys, kind="stable")
        self.keys, self.key_ranks = keys[order], order
        self.left, self.right, self.product = pairs.T
        first = np.full(self.size, len(pairs), np.int64)
        for side in (self.left, self.right):
            np.minimum.at(first, side, np.arange(len(pairs)))
        #: Ranks whose product is part of a pair of lower rank.
        self.early = frozenset(np.flatnonzero(first[self.product] < np.arange(len(pairs))).tolist())

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of each pair, -1 where it does not merge."""
        key = a * self.size + b
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where((self.keys[at] == key) & (a >= 0) & (b >= 0), self.key_ranks[at], -1)


class Splitter:
    """Cuts a text into words: an int is the id of an added token, a str is a normalised word."""

    def __init__(self, vocab: Vocabulary):
        pattern = regex.compile(vocab.pattern)
        self.find, self.spans = pattern.findall, pattern.finditer
        # texts within Latin-1, by far the most, go through the faster standard pattern engine
        small = vocab.pattern
        for kind in (r"\p{L}", r"\p{N}"):
            small = small.replace(kind, spans_of([c for c in range(256) if regex.match(kind, chr(c))]))
        self.find_small = re.compile(small).findall
        self.lower, self.marks = vocab.lower, vocab.marks
        self.odd = re.compile("[" + spans_of([*self.lower, *map(ord, self.marks)]) + "]").search
        self.added = vocab.added
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(vocab.added, key=len, reverse=True))) + ")") if vocab.added else None

    def plain(self, text: str) -> tuple:
        """``text`` normalised and in lower case, and what finds its words: nothing, if this Python's patterns take some characters for others."""
        if text.isascii():
            return text.lower(), self.find_small
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()
        try:
            text.encode("latin-1")
            return text, self.find_small
        except UnicodeEncodeError:
            return (text.translate(self.lower), None) if self.odd(text) else (text, self.find)

    def words(self, text: str) -> list[str]:
        """Words of a stretch of text, as the library's Unicode version has letters, numbers and lower case."""
        text, find = self.plain(text)
        if find:
            return find(text)
        shown = "".join("!" if c in self.marks else c for c in text)
        return [text[m.start() : m.end()] for m in self.spans(shown)]

    def parts(self, token: str) -> list[str]:
        """Words of one of the ``tokens``."""
        try:
            token.encode("latin-1")
            return self.find_small(token)
        except UnicodeEncodeError:
            return [token] if self.odd(token) else self.find(token)  # a word of an odd text is cut already

    def tokens(self, text: str | None) -> list:
        """As a call, but with words that no white space parts in one piece, where ``parts`` can cut it."""
        if not text or self.cut and any(s in text for s in self.added):
            return self(text)
        plain, find = self.plain(text)
        # Python also takes four separators for white space, which the patterns do not
        return plain.split() if find and not any(c in plain for c in "\x1c\x1d\x1e\x1f") else self.words(text)

    def __call__(self, text: str | None) -> list:
        if not text:
            return []
        if self.cut and any(s in text for s in self.added):
            words: list = []
            for part in self.cut.split(text):
                words += [self.added[part]] if part in self.added else self.words(part)
            return words
        return self.words(text)


def merge_words(words: list[bytes], v: Vocabulary) -> list[np.ndarray]:
    """Ids of each (not empty) word, all merged together over one pair occurrence index."""
    if not words:
        return []
    raw = np.frombuffer(b"".join(words), np.uint8)
    ends = np.cumsum([len(w) for w in words])
    starts = np.concatenate([[0], ends[:-1]])
    n = len(raw)
    sym = np.concatenate([v.inner[raw], [-1]])
    sym[ends - 1] = v.last[raw[ends - 1]]
    word = np.repeat(np.arange(len(words)), ends - starts)
    nxt = np.append(np.arange(1, n + 1), n)
    nxt[ends - 1] = n
    prv = np.append(np.arange(-1, n - 1), n)
    prv[starts] = n
    found = v.ranks(sym[:-1], sym[nxt[:-1]])
    at = np.flatnonzero(found >= 0)
    at = at[np.argsort(found[at], kind="stable")]
    uniq, cuts = np.unique(found[at], return_index=True)
    index = {r: [p] for r, p in zip(uniq.tolist(), np.split(at, cuts[1:]))} if len(at) else {}
    fresh: dict[int, list[int]] = {}
    heap = uniq.tolist()
    while heap:
        r = heapq.heappop(heap)
        lists = index.pop(r, [])
        if late := fresh.pop(r, None):
            lists.append(np.array(late, np.int64))
        pos = np.unique(np.concatenate(lists)) if len(lists) > 1 or late else lists[0]
        a, b = v.left[r], v.right[r]
        pos = pos[(sym[pos] == a) & (sym[nxt[pos]] == b)]
        if a == b and len(pos) > 1:  # a run of one symbol merges from its left, without overlap
            run = np.concatenate([[True], nxt[pos[:-1]] != pos[1:]])
            offset = np.arange(len(pos)) - np.maximum.accumulate(np.where(run, np.arange(len(pos)), 0))
            pos = pos[offset % 2 == 0]
        if r in v.early and len(pos) > 1:
            first = np.concatenate([[True], word[pos[1:]] != word[pos[:-1]]])
            if not first.all():
                index[r] = [pos[~first]]
                heapq.heappush(heap, r)
                pos = pos[first]
        if not len(pos):
            continue
        gone = nxt[pos]
        after = nxt[gone]
        sym[pos], sym[gone] = v.product[r], -1
        nxt[pos] = after
        prv[after] = pos
        beside = np.concatenate([prv[pos], pos])
        beside = beside[beside < n]
        got = v.ranks(sym[beside], sym[nxt[beside]])
        ok = got >= 0
        for rank, p in zip(got[ok].tolist(), beside[ok].tolist()):
            if (old := fresh.get(rank)) is not None:
                old.append(p)
            else:
                fresh[rank] = [p]
                if rank not in index:
                    heapq.heappush(heap, rank)
    left = sym[:-1] >= 0
    counts = np.add.reduceat(left, starts)
    return np.split(sym[:-1][left], np.cumsum(counts)[:-1])


class Encoder:
    """Encodes batches of texts to little-endian unsigned 32-bit ids; remembers up to ``keep`` words."""

    def __init__(self, vocab: Vocabulary, keep: int = 600_000):
        self.vocab, self.keep, self.split = vocab, keep, Splitter(vocab)
        self._forget()

    def _forget(self) -> None:
        self.known: dict = {i: np.array([i], "<u4").tobytes() for i in self.vocab.added.values()}

    def _learn(self, words: set) -> None:
        """Remember the ids of words that were not met before."""
        if len(self.known) + len(words) > self.keep:
            self._forget()
        new = {w for w in words if w not in self.known}
        self.known.update(zip(new, self.encode_words(new)))

    def encode_words(self, words: set[str]) -> list[bytes]:
        return [ids.astype("<u4").tobytes() for ids in merge_words([w.encode("utf-8", "surrogatepass") for w in words], self.vocab)]

    def batch(self, texts, chars: int = 1_000_000):
        """The ids of each text, as bytes; words are merged together for about ``chars`` characters of text, and no more texts are held at once."""
        held: list = []
        size = 0
        for t in texts:
            held.append(self.split(t))
            size += len(t or "")
            if size >= chars:
                yield from self._ids(held)
                held, size = [], 0
        yield from self._ids(held)

    def _ids(self, held: list[list]):
        self._learn(set(chain.from_iterable(held)))
        for p in held:
            yield b"".join([self.known[w] for w in p])


_KEPT: dict = {}


def kept(kind: type, *args):
    """An encoder that stays in the Python worker between tasks, with the words it knows; one of each kind."""
    old = _KEPT.get(kind)
    if old is None or old.vocab.text_hash != args[0].text_hash:
        _KEPT[kind] = old = kind(*args)
    return old


def decode(ids: bytes, vocab: Vocabulary) -> str:
    """Tokens of the ids joined by a space, as a file without a decoder asks; special tokens stay."""
    tokens = vocab.tokens
    return " ".join([tokens[i] for i in np.frombuffer(ids, "<u4").tolist()])


def with_ids(docs: DataFrame, vocab: Vocabulary, finish, schema: str, keep: list[str]) -> DataFrame:
    """Narrow pass: ``finish(ids)`` gives the added values of a document, after its ``keep`` columns."""
    shared = docs.sparkSession.sparkContext.broadcast(vocab)
    from pyspark.sql.types import StructType

    out = StructType([docs.schema[c] for c in keep] + list(StructType.fromDDL(schema).fields))

    def run(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        vocab = shared.value
        encoder = kept(Encoder, vocab)
        added = [to_arrow_schema(out).field(i) for i in range(len(keep), len(out))]
        for b in batches:
            rows = [finish(ids, vocab) for ids in encoder.batch(t.as_py() for t in b.column("text"))]
            new = [pa.array([r[i] for r in rows], f.type) for i, f in enumerate(added)]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in keep), *new], out.names)

    return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(run, out)


def digest(ids: bytes, vocab: Vocabulary) -> tuple:
    decoded = decode(ids, vocab)
    return len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(decoded.encode("utf-8", "surrogatepass")).hexdigest()


def round_trip(docs: DataFrame, vocab: Vocabulary, keep: list[str]) -> DataFrame:
    """``keep`` columns with the number of ids, the digest of the ids and the digest of the decoded text."""
    return with_ids(docs, vocab, digest, "n_tokens long, ids_sha256 string, decoded_sha256 string", keep)


def encode(docs: DataFrame, vocab: Vocabulary, keep: list[str]) -> DataFrame:
    """``keep`` columns with the ids themselves."""
    return with_ids(docs, vocab, lambda ids, _: (np.frombuffer(ids, "<u4").tolist(),), "ids array<long>", keep)
