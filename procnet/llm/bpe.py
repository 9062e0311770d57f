"""Exact byte-level BPE encoding and decoding by per-prefix dynamic programming.

For every prefix of a piece at most one token can be the last of its exact encoding. The automaton of the vocabulary
(a trie with suffix links) names the tokens that end at each position; a candidate is the last token when the last
token of the prefix before it is compatible, i.e. when the pair alone would not be merged or split differently.
Back-pointers then give the ids. Work is linear in the piece, whatever its length. The distinct short pieces of a batch are
encoded together, all their prefixes of one length at a time; there the trie names the tokens that start at each position.

Null text counts as empty; empty text has no ids; rows are independent, so repeated rows, ties, empty tables and extra
columns (kept only by ``encode``'s caller) need no rule. A special token's string inside a text becomes that token,
as the library does by default.
"""

from __future__ import annotations

import hashlib
import json
import unicodedata
from functools import lru_cache

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from tokenizers import pre_tokenizers

from . import text as T

SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
#: The published splitting pattern of this vocabulary, with white space as Unicode defines it.
WHITE = r"\x09-\x0d\x20\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
SPLIT = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{WHITE}\p{{L}}\p{{N}}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+")
#: A space between white space on both sides (or the end): the only place where splitting before it could be wrong.
UNSAFE = regex.compile(rf"[{WHITE}] (?:[{WHITE}]|\Z)")
BYTE_LEVEL = pre_tokenizers.ByteLevel(add_prefix_space=False)
#: Slots for answers about pairs, and what a free one holds; characters of a piece that is encoded with others, and bytes of those at a time (some 30 MB).
SLOTS, FREE, SHORT, CHUNK = 524_287, 1 << 62, 64, 1 << 17
#: Kinds of bytes in a word after a space: letters, digits and others, of which runs are pieces; 0 leaves the word to SPLIT.
KIND = np.full(256, 3, np.uint8)
KIND[[*range(9, 14), ord("'"), *range(0x80, 0x100)]] = 0
KIND[[*range(ord("A"), ord("Z") + 1), *range(ord("a"), ord("z") + 1)]] = 1
KIND[[*range(ord("0"), ord("9") + 1)]] = 2
#: Bytes that end a white space character, and some others.
WHITE_END = np.zeros(256, bool)
WHITE_END[[*range(9, 14), 0x20, 0x85, 0x9F, 0xA0, *range(0x80, 0x8B), 0xA8, 0xA9, 0xAF]] = True


@lru_cache(1)
def unsettled():
    """Finds characters that are letters or numbers to one Unicode version only: there the library's own splitter decides."""
    unassigned = "".join(c for c in map(chr, range(0x500, 0x110000)) if unicodedata.category(c) == "Cn")
    return regex.compile("[" + "".join(regex.findall(r"[\p{L}\p{N}]", unassigned)) + "]")


def printable_bytes() -> list[str]:
    """The character that stands for each byte in the vocabulary file."""
    shown = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(256))
    return [chr(b) if b in shown else chr(256 + next(rest)) for b in range(256)]


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of texts."""
    return T.column(pa.RecordBatch.from_arrays([column], ["text"]), "text")


class Table:
    """Numbers by key, neither negative, looked up many at a time; a taken slot sends its key to the next one."""

    def __init__(self, keys: np.ndarray, values: np.ndarray) -> None:
        bits = len(keys).bit_length() + 2
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.values = np.full(1 << bits, -1, np.int64), np.full(1 << bits, -1, np.int32)
        slots = self.slots(keys)
        while len(keys):
            free = self.keys[slots] < 0
            self.keys[slots[free]] = keys[free]
            held = self.keys[slots] == keys
            self.values[slots[held]] = values[held]
            keys, values, slots = keys[~held], values[~held], slots[~held] + 1 & self.mask

    def slots(self, keys: np.ndarray) -> np.ndarray:
        return (keys.view(np.uint64) * np.uint64(T.BASES[0]) >> self.shift).view(np.int64)

    def get(self, keys: np.ndarray) -> np.ndarray:
        """The values, -1 for keys that are absent."""
        slots = self.slots(keys)
        have = self.keys[slots]
        found = have == keys
        out = np.where(found, self.values[slots], np.int32(-1))
        at = np.flatnonzero(~found & (have >= 0))
        while len(at):
            slots[at] = slots[at] + 1 & self.mask
            have = self.keys[slots[at]]
            found = have == keys[at]
            out[at[found]] = self.values[slots[at[found]]]
            at = at[~found & (have >= 0)]
        return out


class Codec:
    """Encoder and decoder of one vocabulary file."""

    def __init__(self, text: str) -> None:
        spec = json.loads(text)
        vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
        self.shown = printable_bytes()
        back = {ord(c): b for b, c in enumerate(self.shown)}
        self.bytes = [b""] * (max(*vocab.values(), *(a["id"] for a in spec["added_tokens"])) + 1)
        special = {a["content"]: a["id"] for a in spec["added_tokens"]}
        for token, i in vocab.items():
            self.bytes[i] = token.encode() if token in special else bytes(back[ord(c)] for c in token)
        for token, i in special.items():
            self.bytes[i] = token.encode()
        self.special = special
        self.cut = regex.compile("|".join(map(regex.escape, sorted(special, key=len, reverse=True)))) if special else None
        self.joined: dict[tuple[int, int], int] = {}
        self.parts: dict[int, tuple[int, int]] = {}
        for m in merges:
            a, b = m.split(" ") if isinstance(m, str) else m
            pair, made = (vocab[a], vocab[b]), vocab[a + b]
            self.joined.setdefault(pair, made)
            self.parts.setdefault(made, pair)
        self.automaton = ahocorasick.Automaton()
        for token, i in vocab.items():
            if token not in special:
                self.automaton.add_word(self.bytes[i].decode("latin-1"), (len(self.bytes[i]), i))
        self.automaton.make_automaton()
        self.pairs = [FREE] * SLOTS
        self.tables(vocab.items())

    def tables(self, vocab) -> None:
        """What encoding many pieces at a time looks up: the trie, the merges, and answers about pairs in a table of fixed size."""
        children: dict[int, int] = {}
        ends: dict[int, int] = {}
        for token, i in vocab:
            if token not in self.special:
                node = 0
                for b in self.bytes[i]:
                    node = children.setdefault(node << 8 | b, len(children) + 1)
                ends[node] = i
        array = lambda x: np.fromiter(x, np.int64, len(x))
        self.trie = Table(array(children.keys()), array(children.values()))
        self.token = np.full(len(children) + 1, -1, np.int32)
        self.token[array(ends.keys())] = array(ends.values())
        # Two bytes from the root at once: most starts need no more.
        self.root = np.array([children.get(b, -1) for b in range(256)], np.int32)
        self.second = np.array([children.get(children.get(a, -1) << 8 | b, -1) for a in range(256) for b in range(256)], np.int32)
        self.merges = Table(array([a << 24 | b for a, b in self.joined]), array(self.joined.values()))
        self.halves = np.full((2, len(self.bytes)), -1, np.int64)
        for made, pair in self.parts.items():
            self.halves[:, made] = pair
        self.length = array([len(b) for b in self.bytes])
        self.answers = np.full(SLOTS, FREE, np.int64)

    def compatible(self, left: int, right: int) -> bool:
        """Whether the exact encoding of the two tokens' text is the two tokens themselves.

        Undo merges in the order of their ranks from the border outwards; a merge across the border that would have
        come before the merge undone last means that the border would not have survived.
        """
        limit = 1 << 62
        while True:
            across = self.joined.get((left, right))
            if across is not None and across < limit:
                return False
            parts_l, parts_r = self.parts.get(left), self.parts.get(right)
            if left > right and parts_l or not parts_r and parts_l:
                limit, left = left, parts_l[1]
            elif parts_r:
                limit, right = right + 1, parts_r[0]
            else:
                return True

    def fitting(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """``compatible`` for many pairs."""
        out, at, limit = np.ones(len(left), bool), np.arange(len(left)), np.full(len(left), 1 << 62)
        while len(at):
            across = self.merges.get(left << 24 | right)
            cut = (across >= 0) & (across < limit)
            out[at[cut]] = False
            in_left, in_right = self.halves[1, left], self.halves[0, right]
            undo = (in_left >= 0) & ((left > right) | (in_right < 0))
            go = ~cut & (undo | (in_right >= 0))
            limit = np.where(undo, left, right + 1)[go]
            left, right, at = np.where(undo, in_left, left)[go], np.where(undo, right, in_right)[go], at[go]
        return out

    def known(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """``fitting`` by the answers kept: a slot holds the last pair that asked for it, inverted if it doesn't fit."""
        pairs = left << 24 | right
        slots = pairs % SLOTS
        held = self.answers[slots]
        out = held == pairs
        new = np.flatnonzero(~out & (held != ~pairs))
        if len(new):
            out[new] = fits = self.fitting(left[new], right[new])
            self.answers[slots[new]] = np.where(fits, pairs[new], ~pairs[new])
        return out

    def encoded_together(self, data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of short pieces that follow each other, and the number of ids before each byte and the end."""
        lengths = np.diff(starts, append=len(data))
        begin, stop = np.repeat(starts, lengths), np.repeat(starts + lengths, lengths)
        data = data.astype(np.int64)
        # All tokens from all places, each as its place and its last byte.
        at = np.arange(len(data))
        node, n, found = self.root[data], 1, []
        while True:
            token = self.token[node]
            hit = token >= 0
            found.append((at[hit], at[hit] + (n - 1), token[hit]))
            inside = at + n < stop[at]
            at, node = at[inside], node[inside]
            if not len(at):
                break
            byte = data[at + n]
            node = self.second[data[at] << 8 | byte] if n == 1 else self.trie.get(node.astype(np.int64) << 8 | byte)
            on = node >= 0
            at, node, n = at[on], node[on], n + 1
        at, end, token = (np.concatenate(x) for x in zip(*found, strict=True))
        into = at - begin[at]
        order = np.argsort(into.astype(np.uint16), kind="stable")
        at, end, token = at[order], end[order], token[order]
        # The last token of each prefix, by its last byte; tokens that start at the same place of their pieces go together.
        last = np.full(len(data), -1, np.int64)
        edges = np.cumsum(np.bincount(into)).tolist()
        last[end[: edges[0]]] = token[: edges[0]]
        for a, b in zip(edges, edges[1:], strict=False):
            e, s, t = end[a:b], at[a:b], token[a:b].astype(np.int64)
            open_ = last[e] < 0
            e, t, before = e[open_], t[open_], last[s[open_] - 1]
            fits = (before >= 0) & self.known(before, t)
            last[e[fits]] = t[fits]
        taken, end = np.zeros(len(data), bool), starts + lengths - 1
        while len(end):
            taken[end] = True
            start = end + 1 - self.length[last[end]]
            end = start[start > begin[end]] - 1
        return last[taken].astype("<u4"), np.concatenate(([0], np.cumsum(taken)))

    def encoded(self, text: str) -> bytes:
        """Ids of one piece, as little-endian unsigned 32-bit integers. Answers about pairs stay in a table of fixed size."""
        raw = text.encode()
        last, pairs = [-1] * (len(raw) + 1), self.pairs
        for end, (n, token) in self.automaton.iter(raw.decode("latin-1")):
            if last[end + 1] < 0:
                start = end + 1 - n
                if not start:
                    last[end + 1] = token
                elif (before := last[start]) >= 0:
                    pair = before << 24 | token
                    known = pairs[pair % SLOTS]
                    if known == pair:
                        last[end + 1] = token
                    elif known != ~pair:  # a slot holds the last pair that asked for it, inverted if it doesn't fit
                        fits = self.compatible(before, token)
                        pairs[pair % SLOTS] = pair if fits else ~pair
                        if fits:
                            last[end + 1] = token
        ids, at = [], len(raw)
        while at:
            ids.append(last[at])
            at -= len(self.bytes[last[at]])
        return np.array(ids[::-1], "<u4").tobytes()

    def found(self, text: str) -> list[str]:
        if not text.isascii() and max(text) > "\u0500" and unsettled().search(text):
            return [text[a:b] for _, (a, b) in BYTE_LEVEL.pre_tokenize_str(text)]
        return SPLIT.findall(text)

    def mixed(self, text: str) -> list[str | bytes]:
        """Pieces of a text, and the ids of its special tokens."""
        out, at = [], 0
        for m in self.cut.finditer(text) if self.cut else ():
            out += [*self.found(text[at : m.start()]), np.array([self.special[m[0]]], "<u4").tobytes()]
            at = m.end()
        return out + self.found(text[at:])

    def joint(self, lists: list[list[str | bytes]]) -> list[bytes]:
        """Ids of each list of pieces; each distinct piece is encoded once."""
        made = {p: b"" for found in lists for p in found if isinstance(p, str)}
        short = [p for p in made if len(p) < SHORT]
        raw = [p.encode() for p in short]
        to = np.cumsum([0, *map(len, raw)])
        for a, b in T.blocks(to, CHUNK):
            ids, before = self.encoded_together(np.frombuffer(b"".join(raw[a:b]), np.uint8), to[a:b] - to[a])
            ids, at = ids.tobytes(), (4 * before[to[a : b + 1] - to[a]]).tolist()
            made |= zip(short[a:b], (ids[i:j] for i, j in zip(at, at[1:], strict=False)), strict=True)
        made |= {p: self.encoded(p) for p in made if len(p) >= SHORT}
        return [b"".join([p if isinstance(p, bytes) else made[p] for p in found]) for found in lists]

    def plain_words(self, buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words of known kinds, each after a space, and how many each has."""
        out, counts = [np.zeros(0, "<u4")], [np.zeros(0, np.int64)]
        for i, j in T.blocks(off, CHUNK):
            words, at = buf[off[i] : off[j]], off[i : j + 1] - off[i]
            lengths = np.diff(at)
            places = np.arange(len(words)) + np.repeat(np.arange(1, j - i + 1), lengths)
            data = np.full(len(words) + j - i, 0x20, np.uint8)
            data[places] = words
            kind = KIND[words]
            begins = np.zeros(len(data), bool)
            begins[places[1:]] = kind[1:] != kind[:-1]
            at += np.arange(j - i + 1)
            begins[at[:-1][lengths > 0] + 1] = False
            begins[at[:-1]] = True
            ids, before = self.encoded_together(data, np.flatnonzero(begins))
            out.append(ids)
            counts.append(np.diff(before[at]))
        return np.concatenate(out), np.concatenate(counts)

    def encode(self, text: str) -> bytes:
        return self.encode_all([text])[0]

    def whole(self, texts: list[str], column: pa.Array) -> np.ndarray:
        """Which texts are not cut into words: those without a space, with a special token or with an unsafe space."""
        buf, off = flat(column)
        spaces = np.flatnonzero(buf == 0x20)
        rows = np.searchsorted(off, spaces, "right") - 1
        out = np.ones(len(texts), bool)
        out[rows] = False
        doubt = np.unique(rows[(spaces > 0) & WHITE_END[buf[spaces - 1]]])
        out[[i for i in doubt.tolist() if UNSAFE.search(texts[i])]] = True
        if self.cut:
            out[[i for i, t in enumerate(texts) if self.cut.search(t)]] = True
        return out

    def items(self, words: pa.Array) -> tuple[list[list[str]], np.ndarray, np.ndarray, np.ndarray]:
        """Pieces of the words, each after a space, that are not of known kinds; ids and their numbers of those that are; and
        the place of each word among the latter, then the former."""
        buf, off = flat(words)
        unknown = np.concatenate(([0], np.cumsum(KIND[buf] == 0)))[off]
        easy = (np.diff(unknown) == 0) & (np.diff(off) < SHORT - 1)
        ids, counts = self.plain_words(*flat(words.filter(pa.array(easy))))
        place = np.empty(len(words), np.int64)
        place[easy], place[~easy] = np.arange(len(counts)), np.arange(len(counts), len(words))
        return [self.found(" " + w) for w in words.filter(pa.array(~easy)).to_pylist()], ids, counts, place

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """Ids of each text. A piece never crosses the place before a space that UNSAFE allows: there texts are cut into words,
        and each distinct word is encoded once."""
        column = pa.array(texts, pa.string())
        whole = self.whole(texts, column)
        lists = pc.split_pattern(column.filter(pa.array(~whole)), " ")
        words, to = lists.flatten(), np.asarray(lists.offsets).astype(np.int64)
        coded, heads = words.dictionary_encode(), to[:-1]
        hard, ids, counts, place = self.items(coded.dictionary)
        first = [self.found(w) for w in words.take(pa.array(heads)).to_pylist()]
        rest = self.joint([*hard, *first, *(self.mixed(texts[i]) for i in np.flatnonzero(whole).tolist())])
        ids = np.concatenate([ids, np.frombuffer(b"".join(rest), "<u4")])
        counts = np.concatenate([counts, np.fromiter((len(x) // 4 for x in rest), np.int64, len(rest))])
        begin = np.cumsum(counts) - counts
        # The items of all texts in order: words, of which a text's first has no space before it, and whole texts.
        cut = place[np.asarray(coded.indices)]
        cut[heads] = np.arange(len(place), len(place) + len(heads))
        per = np.ones(len(texts), np.int64)
        per[~whole] = np.diff(to)
        ends = np.concatenate(([0], np.cumsum(per)))
        alone = np.zeros(ends[-1], bool)
        alone[ends[1:][whole] - 1] = True
        order = np.empty(len(alone), np.int64)
        order[alone], order[~alone] = np.arange(len(place) + len(heads), len(counts)), cut
        out = []
        for i, j in T.blocks(ends, CHUNK):
            items = order[ends[i] : ends[j]]
            n = counts[items]
            upto = np.concatenate(([0], np.cumsum(n)))
            raw = ids[np.repeat(begin[items] - upto[:-1], n) + np.arange(upto[-1])].tobytes()
            at = (4 * upto[ends[i : j + 1] - ends[i]]).tolist()
            out += [raw[a:b] for a, b in zip(at, at[1:], strict=False)]
        return out

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.bytes.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


@lru_cache(2)
def codec(spec: str) -> Codec:
    return Codec(spec)


def encode(docs: DataFrame, tokenizer: str, text: str = "text", key: str = "doc_id", with_ids: bool = False) -> DataFrame:
    """One row per document: its number of tokens, digests of ids and of the decoded text, and the ids if asked for.

    ``tokenizer``: path of a public vocabulary file, read on the driver and sent to each task (1.5 MB, fixed).
    """
    with open(tokenizer, encoding="utf-8") as f:
        spec = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(batches):
        c = codec(spec.value)
        T.FORGET["bpe"] = codec.cache_clear
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            n, a, b, kept = [], [], [], []
            for ids in c.encode_all(texts):
                n.append(len(ids) // 4)
                a.append(hashlib.sha256(ids).hexdigest())
                b.append(hashlib.sha256(c.decode(ids).encode()).hexdigest())
                if with_ids:
                    kept.append(np.frombuffer(ids, "<u4").astype(np.int32))
            cols = [batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(kept, pa.list_(pa.int32()))] if with_ids else cols, [*names, "ids"] if with_ids else names)

    return docs.selectExpr(f"cast(`{key}` as long) as doc_id", f"cast(`{text}` as string) as text").mapInArrow(T.tidy(run, "bpe"), SCHEMA + ", ids array<int>" * with_ids)
