"""Byte-pair encoding by a segment tree over adjacent pair ranks.

A word of ``n`` symbols has ``n - 1`` adjacent pairs.  A segment tree keeps, for every
range of pairs, the smallest ``(rank, position)``; its root is therefore the leftmost pair of
lowest rank, the next merge.  A merge changes three leaves (the merged pair and its two
neighbours), each a logarithmic update, and the loop ends when the root holds no mergeable
pair.  Short words run through the tree in lockstep (one numpy row per word); long ones walk a
plain list tree, so a megabyte without white space costs ``O(n log n)``.

``Codec`` reads a vocabulary file of the public ``tokenizers`` format.  Vocabularies that drop white space
are split over whole buffers: code points get their class from a table, words are runs of a class, a buffer's
distinct words are looked up once, and ids are gathered for all occurrences together.  What has been
encoded is kept per Python worker up to ``cache_entries``; a full cache stops growing, so memory is
bounded and results never depend on it.
"""

from __future__ import annotations

import json
import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex

from graphsieve.llm.util import LARGE_CACHES

_NONE = np.int64(1) << 62
_POS_BITS = 20
_ROW_TREE_MAX = 64
#: Characters split and looked up at once.
_PIECE = 1 << 21


def byte_alphabet() -> dict[int, str]:
    """Byte -> printable stand-in used by byte-level vocabularies: printable Latin-1 bytes stand for
    themselves, the others take code points from 256 upwards in byte order."""
    keep = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {b: chr(b) for b in keep}
    spare = iter(range(256, 512))
    return out | {b: chr(next(spare)) for b in range(256) if b not in out}


class MergeTable:
    """Pair keys in an open hash table, with the rank and the merged symbol of each."""

    def __init__(self, pairs: list[tuple[int, int]], merged: list[int]):
        keys = np.array([(a << 20) | b for a, b in pairs], dtype=np.int64)
        self.keys = np.append(keys, -1)  # the last entry stands for an empty slot
        self.bits = max(4, (4 * len(pairs)).bit_length())
        self.slots = np.full((1 << self.bits) + len(pairs), len(pairs), dtype=np.int32)
        for r, at in enumerate(self._slot(keys).tolist()):
            while self.slots[at] != len(pairs):
                at += 1
            self.slots[at] = r
        self.merged = np.array(merged, dtype=np.int64)
        self.by_pair = {(a, b): r for r, (a, b) in enumerate(pairs)}
        self.merged_list = list(merged)

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, or -1."""
        key, none = (left << 20) | right, len(self.keys) - 1
        at = self._slot(key)
        found = self.slots[at]
        open_ = np.nonzero((found != none) & (self.keys[found] != key))[0]
        while open_.size:
            at[open_] += 1
            again = self.slots[at[open_]]
            found[open_] = again
            open_ = open_[(again != none) & (self.keys[again] != key[open_])]
        return np.where(found == none, -1, found).astype(np.int64)


def _leaf(table: MergeTable, left: np.ndarray, right: np.ndarray, pos: np.ndarray) -> np.ndarray:
    r = table.rank(left, right)
    return np.where(r >= 0, (r << _POS_BITS) | pos, _NONE)


def _merge_rows(table: MergeTable, flat: np.ndarray, length: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Lockstep trees for words of at most ``size + 1`` symbols; ``size`` is a power of two.  ``flat`` holds the
    symbols of the words one after another; so does the result, with the new lengths."""
    n, wide, span = len(length), size + 2, 2 * size
    cols = np.arange(wide)
    alive = cols < length[:, None]
    sym = np.zeros((n, wide), dtype=np.int64)
    sym[alive] = flat
    nxt = np.where(cols + 1 < length[:, None], cols + 1, size + 1).ravel()
    prv = np.tile(cols - 1, n)
    tree = np.full((n, span), _NONE)
    rows, at = np.nonzero(cols[:size] + 1 < length[:, None])
    tree[rows, size + at] = _leaf(table, sym[rows, at], sym[rows, at + 1], at)
    half = size
    while half > 1:
        half //= 2
        tree[:, half : 2 * half] = np.minimum(tree[:, 2 * half : 4 * half : 2], tree[:, 2 * half + 1 : 4 * half : 2])
    counts, alive, sym, tree = length.copy(), alive.ravel(), sym.ravel(), tree.ravel()
    live = np.nonzero(tree[1::span] < _NONE)[0]
    while live.size:
        root = tree[live * span + 1]
        pos, fresh = root & ((1 << _POS_BITS) - 1), table.merged[root >> _POS_BITS]
        row = live * wide
        gone = nxt[row + pos]
        after = nxt[row + gone]
        sym[row + pos] = fresh
        alive[row + gone] = False
        counts[live] -= 1
        nxt[row + pos] = after
        prv[row + after] = pos
        before = prv[row + pos]
        has_next, has_prev = np.nonzero(after <= size)[0], np.nonzero(before >= 0)[0]
        where = live * span + size
        tree[where + pos] = _NONE
        if has_next.size:
            i = has_next
            tree[where[i] + pos[i]] = _leaf(table, fresh[i], sym[row[i] + after[i]], pos[i])
        inside = gone < size
        tree[where[inside] + gone[inside]] = _NONE
        i = has_prev
        if i.size:
            tree[where[i] + before[i]] = _leaf(table, sym[row[i] + before[i]], fresh[i], before[i])
        base = np.concatenate([live, live[inside], live[i]]) * span
        node = np.concatenate([pos, gone[inside], before[i]]) + size
        up = size
        while up > 1:
            up >>= 1
            node >>= 1
            kid = base + 2 * node
            tree[base + node] = np.minimum(tree[kid], tree[kid + 1])
        live = live[tree[live * span + 1] < _NONE]
    return sym[alive], counts


def _merge_long(table: MergeTable, sym: list[int]) -> np.ndarray:
    """The same tree over Python lists, for one long word."""
    n, size = len(sym), 1
    while size < n:
        size *= 2
    none = (1 << 60, 0)
    ranks, merged = table.by_pair, table.merged_list

    def leaf(i: int, j: int):
        r = ranks.get((sym[i], sym[j])) if j < n and i >= 0 else None
        return none if r is None else (r, i)

    tree = [none] * (2 * size)
    for i in range(n - 1):
        tree[size + i] = leaf(i, i + 1)
    for i in range(size - 1, 0, -1):
        tree[i] = min(tree[2 * i], tree[2 * i + 1])
    nxt, prv = list(range(1, n + 1)), list(range(-1, n - 1))
    alive = bytearray(b"\x01") * n
    while tree[1] is not none and tree[1] < none:
        rank, i = tree[1]
        j = nxt[i]
        k = nxt[j]
        sym[i], nxt[i], alive[j] = merged[rank], k, 0
        if k < n:
            prv[k] = i
        for at, value in ((j, none), (i, leaf(i, k)), (prv[i], leaf(prv[i], i))):
            if at < 0:
                continue
            node = size + at
            tree[node] = value
            node >>= 1
            while node:
                best = min(tree[2 * node], tree[2 * node + 1])
                if tree[node] == best:
                    break
                tree[node] = best
                node >>= 1
    return np.array([s for s, a in zip(sym, alive) if a], dtype=np.int64)


def merge_flat(table: MergeTable, flat: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of all words after all merges and the new lengths, in the given order."""
    counts, begin = length.astype(np.int64), np.cumsum(length) - length
    done: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    size = np.where(length < 2, 0, np.where(length - 1 > _ROW_TREE_MAX, -1, 2))
    short = np.nonzero(size == 2)[0]
    size[short] = 1 << np.maximum(1, np.ceil(np.log2(np.maximum(length[short] - 1, 1))).astype(np.int64))
    for kind in np.unique(size).tolist():
        members = np.nonzero(size == kind)[0]
        if kind < 0:
            got = [_merge_long(table, flat[begin[i] : begin[i] + length[i]].tolist()) for i in members.tolist()]
            done += [(members[j : j + 1], g, np.array([len(g)])) for j, g in enumerate(got)]
            continue
        for lo in range(0, len(members), 8192):
            part = members[lo : lo + 8192]
            taken = flat[ranges(begin[part], length[part])]
            done.append((part, taken, counts[part]) if kind == 0 else (part, *_merge_rows(table, taken, length[part], kind)))
    for part, _, n in done:
        counts[part] = n
    out, begin = np.empty(int(counts.sum()), np.int64), np.cumsum(counts) - counts
    for part, ids, n in done:
        out[ranges(begin[part], n)] = ids
    return out, counts


def ranges(begin: np.ndarray, length: np.ndarray) -> np.ndarray:
    """``begin[0], begin[0] + 1, ...`` for each length, one after another."""
    ends = np.cumsum(length)
    return np.repeat(begin - (ends - length), length) + np.arange(int(ends[-1]) if len(ends) else 0)


def merge_words(table: MergeTable, words: list[list[int]]) -> list[np.ndarray]:
    """Symbols of every word after all merges, in the given order."""
    if not words:
        return []
    length = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    flat = np.fromiter((s for w in words for s in w), dtype=np.int64, count=int(length.sum()))
    out, counts = merge_flat(table, flat, length)
    return np.split(out, np.cumsum(counts)[:-1])


@lru_cache(maxsize=1)
def char_classes() -> np.ndarray:
    """Class of each code point: 0 white space, 1 letter, 2 number, 3 any other."""
    table, every = np.full(0x110000, 3, np.uint8), "".join(map(chr, range(0x110000)))
    for kind, pattern in enumerate((r"\s+", r"\p{L}+", r"\p{N}+")):
        for m in regex.finditer(pattern, every):
            table[m.start() : m.end()] = kind
    return table


def split_words(texts: list[str]) -> tuple[pa.Array, np.ndarray]:
    """The words of all texts one after another, as bytes, and how many each text has: runs of letters, single
    numbers, runs of other signs, and the shortened endings 's 't 're 've 'm 'll 'd where they begin a run."""
    joined = "\n".join([*texts, "\n\n\n"])
    cp = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    kind = char_classes()[cp]
    new = np.ones(len(cp), bool)
    np.not_equal(kind[1:], kind[:-1], out=new[1:])
    new |= kind == 2
    quote = np.nonzero(cp[:-3] == 39)[0]
    quote = quote[new[quote]]
    a, b = cp[quote + 1], cp[quote + 2]
    single = np.isin(a, [ord(c) for c in "stmd"])
    double = ((b == ord("e")) & np.isin(a, [ord("r"), ord("v")])) | ((a == ord("l")) & (b == ord("l")))
    for hit, step in ((quote[single], 2), (quote[double], 3)):
        new[hit + 1] = False
        new[hit[kind[hit + step] == 1] + step] = True
    kept = kind != 0
    raw = np.frombuffer(joined.encode("utf-8", "surrogatepass"), np.uint8)
    if len(raw) == len(cp):
        data, offsets = raw[kept], np.nonzero(new[kept])[0]
    else:
        width = 1 + (cp >= 0x80).view(np.uint8) + (cp >= 0x800).view(np.uint8) + (cp >= 0x10000).view(np.uint8)
        data, wide = raw[np.repeat(kept, width)], width[kept]
        offsets = (np.cumsum(wide, dtype=np.int64) - wide)[new[kept]]
    words = pa.Array.from_buffers(pa.binary(), len(offsets), [None, pa.py_buffer(np.append(offsets, len(data)).astype(np.int32)), pa.py_buffer(data)])
    ends = np.cumsum([len(t) + 1 for t in texts])
    upto = np.searchsorted(np.nonzero(new & kept)[0], ends)
    return words, np.diff(upto, prepend=0)


def _pieces(text: str):
    """The text in pieces of about ``_PIECE`` characters, cut before spaces; a run without any is one piece."""
    at = 0
    while len(text) - at > _PIECE:
        cut = text.rfind(" ", at + 1, at + _PIECE)
        cut = cut if cut > 0 else text.find(" ", at + _PIECE)
        if cut < 0:
            break
        yield text[at:cut]
        at = cut
    yield text[at:]


class Codec:
    """Encoder and decoder of one vocabulary file.  ``style`` is ``byte`` (byte-level, white space
    kept) or ``word`` (lower case, words end in a marker, white space dropped)."""

    def __init__(self, file: str, style: str, cache_entries: int = 350_000):
        with open(file, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]]
        self.style, self.cache_entries = style, cache_entries
        self.table = MergeTable([(vocab[a], vocab[b]) for a, b in merges], [vocab[a + b] for a, b in merges])
        alphabet = byte_alphabet()
        self.byte_id = [vocab[alphabet[b]] for b in range(256)]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.special_re = regex.compile("|".join(map(regex.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        self.marks = tuple(self.special)
        if style == "byte":
            self.word_re = regex.compile(r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+""")
        else:
            self.byte_ids = np.array(self.byte_id, np.int64)
            self.end_ids = np.array([vocab[alphabet[b] + "</w>"] for b in range(256)], np.int64)
        self.space_runs = regex.compile(r" \s|\s |^ | $")
        back = {c: b for b, c in alphabet.items()}
        size = max([*vocab.values(), *self.special.values()]) + 1
        self.bytes_of: list[bytes] = [b""] * size
        for text, i in vocab.items():
            self.bytes_of[i] = bytes(back[c] for c in text) if all(c in back for c in text) else text.encode()
        for text, i in self.special.items():
            self.bytes_of[i] = text.encode()
        self.decimal = [str(i).encode() for i in range(size)]
        self.words: dict[str, bytes] = {}
        self.chunks: dict[str, bytes] = {}
        self.spaced: dict[str, bytes] = {}
        self.known: dict[bytes, int] = {}  # word -> its place in the three arrays below
        self.ids, self.first, self.size = np.zeros(0, np.uint32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    # ---- words -> packed ids (little-endian unsigned 32 bit) ----
    def _symbols(self, word: str) -> list[int]:
        raw = word.encode("utf-8", "surrogatepass")
        return [self.byte_id[b] for b in raw]

    def _learn(self, fresh: list[str]) -> dict[str, bytes]:
        fresh = list(dict.fromkeys(fresh))
        got = merge_words(self.table, [self._symbols(w) for w in fresh])
        return {w: ids.astype("<u4").tobytes() for w, ids in zip(fresh, got)}

    def _encode_chunks(self, fresh: set[str], prefix: str, cache: dict[str, bytes]) -> dict[str, bytes]:
        """Packed ids of white-space-delimited chunks, each preceded by ``prefix``."""
        parts = {c: self.word_re.findall(prefix + c) for c in fresh}
        known = self.words
        new = self._learn([w for ws in parts.values() for w in ws if w not in known])
        if len(known) < self.cache_entries:
            known.update(new)
            new = {}
        get = known.get
        out = {c: b"".join([get(w) or new[w] for w in ws]) for c, ws in parts.items()}
        if len(cache) < self.cache_entries:
            cache.update(out)
        return out

    def _normal(self, text: str) -> str:
        if not unicodedata.is_normalized("NFC", text):
            text = unicodedata.normalize("NFC", text)
        return "".join(map(str.lower, text)) if "Σ" in text else text.lower()

    def encode_flat(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after another, and how many each has (style ``word``); null counts as empty.  Long texts are
        split at spaces, which no word crosses, and encoded piece by piece."""
        segments, mark = [], []  # what is encoded; the special id that follows it, or -1
        per_text = np.zeros(len(texts), np.int64)
        for i, text in enumerate(texts):
            text, at, ends = text or "", 0, []
            if self.special_re and any(m in text for m in self.marks):
                ends = [(m.start(), m.end(), self.special[m[0]]) for m in self.special_re.finditer(text)]
            for stop, after, special in (*ends, (len(text), len(text), -1)):
                pieces = list(_pieces(self._normal(text[at:stop])))
                segments += pieces
                mark += [-1] * (len(pieces) - 1) + [special]
                per_text[i] += len(pieces)
                at = after
        if not segments:
            return np.zeros(0, np.uint32), per_text
        outs, counts, lo, held = [], [], 0, 0
        for hi, segment in enumerate(segments, 1):
            held += len(segment)
            if held >= _PIECE or hi == len(segments):
                out, n = self._encode_segments(segments[lo:hi])
                outs.append(out)
                counts.append(n)
                lo, held = hi, 0
        out, per_segment, mark = np.concatenate(outs), np.concatenate(counts), np.array(mark)
        special = np.nonzero(mark >= 0)[0]
        if len(special):
            out = np.insert(out, np.cumsum(per_segment)[special], mark[special].astype(np.uint32))
            per_segment[special] += 1
        upto = np.concatenate([[0], np.cumsum(per_segment)])[np.concatenate([[0], np.cumsum(per_text)])]
        return out, np.diff(upto)

    def _encode_segments(self, segments: list[str]) -> tuple[np.ndarray, np.ndarray]:
        words, count = split_words(segments)
        coded = words.dictionary_encode()
        first, size, ids, place = self._places(coded.dictionary)
        at = place[coded.indices.to_numpy()]
        length = size[at]
        ends = np.concatenate([[0], np.cumsum(length)])
        return ids[ranges(first[at], length)], np.diff(ends[np.cumsum(count)], prepend=0)

    def _places(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """``(first, size, ids, place)``: the ids of word ``i`` are ``size[p]`` from ``first[p]`` with ``p = place[i]``."""
        names = words.to_pylist()
        place = np.array([self.known.get(w, -1) for w in names], np.int64)
        fresh = np.nonzero(place < 0)[0]
        first, size, ids = self.first, self.size, self.ids
        if len(fresh):
            some = words.take(pa.array(fresh))
            offsets = np.frombuffer(some.buffers()[1], np.int32)[some.offset : some.offset + len(some) + 1].astype(np.int64)
            raw = np.frombuffer(some.buffers()[2], np.uint8)
            symbols, last = self.byte_ids[raw[offsets[0] : offsets[-1]]], offsets[1:] - 1
            symbols[last - offsets[0]] = self.end_ids[raw[last]]
            got, n = merge_flat(self.table, symbols, np.diff(offsets))
            place[fresh] = len(first) + np.arange(len(fresh))
            first, size, ids = np.concatenate([first, len(ids) + np.cumsum(n) - n]), np.concatenate([size, n]), np.concatenate([ids, got.astype(np.uint32)])
            if len(self.known) < self.cache_entries:
                self.known.update(zip([names[i] for i in fresh.tolist()], place[fresh].tolist()))
                self.first, self.size, self.ids = first, size, ids
        return first, size, ids, place

    def encode_batch(self, texts: list[str | None]) -> list[bytes]:
        """Packed ids of every text; null counts as empty."""
        if self.style == "word":
            ids, n = self.encode_flat(texts)
            ends = np.cumsum(n).tolist()
            return [ids[a:b].tobytes() for a, b in zip([0, *ends], ends)]
        plan: list[list] = []
        need_first: set[str] = set()
        need_spaced: set[str] = set()
        loose: set[str] = set()
        for text in texts:
            pieces: list = []
            plan.append(pieces)
            if not text:
                continue
            segments = [text]
            if self.special_re and any(m in text for m in self.marks):
                segments, at = [], 0
                for m in self.special_re.finditer(text):
                    segments += [text[at : m.start()], self.special[m[0]]]
                    at = m.end()
                segments.append(text[at:])
            for seg in segments:
                if isinstance(seg, int):
                    pieces.append(("id", seg))
                elif not seg:
                    continue
                elif self.space_runs.search(seg):
                    words = self.word_re.findall(seg)
                    loose.update(w for w in words if w not in self.words)
                    pieces.append(("words", words))
                else:
                    head, *rest = seg.split(" ")
                    if head not in self.chunks:
                        need_first.add(head)
                    spaced = self.spaced
                    need_spaced.update([c for c in rest if c not in spaced])
                    pieces.append(("first", [head]))
                    pieces.append(("spaced", rest))
        first = self._encode_chunks(need_first, "", self.chunks) if need_first else {}
        spaced = self._encode_chunks(need_spaced, " ", self.spaced) if need_spaced else {}
        words = self._learn([w for w in loose if w not in self.words]) if loose else {}
        look = {"first": (self.chunks, first), "spaced": (self.spaced, spaced), "words": (self.words, words)}
        out = []
        for pieces in plan:
            got: list[bytes] = []
            for kind, items in pieces:
                if kind == "id":
                    got.append(int(items).to_bytes(4, "little"))
                    continue
                cache, new = look[kind]
                found = list(map(cache.get, items))
                if None in found:
                    found = [new[c] if x is None else x for c, x in zip(items, found)]
                got += found
            out.append(b"".join(got))
        return out

    def decode_bytes(self, ids: list[int]) -> bytes:
        """Bytes of the ids (byte style)."""
        return b"".join(map(self.bytes_of.__getitem__, ids))

    def decode(self, ids: list[int]) -> str:
        """Text of the ids; bytes that are no UTF-8 become replacement characters, special tokens stay."""
        return self.decode_bytes(ids).decode("utf-8", "replace")

    def byte_lengths(self) -> np.ndarray:
        return np.array([len(b) for b in self.bytes_of], dtype=np.int64)


@lru_cache(maxsize=4)
def codec(file: str, style: str) -> Codec:
    """One codec per worker process and vocabulary."""
    return Codec(file, style)


LARGE_CACHES += [codec, char_classes]
