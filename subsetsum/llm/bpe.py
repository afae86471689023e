"""BPE encoding and decoding over a trie of distinct words (operator 5).

A word is a sequence of byte symbols whose last one carries the end-of-word mark. The merge procedure has this
property: a sequence of tokens is the procedure's result if and only if each neighbouring pair is the result for the
two tokens joined. So for every prefix there is exactly one possible last token: one that ends there and is
compatible with the last token of the prefix before it. Distinct words of a slice go into a trie; a depth-first walk
gives each node its last token once, whatever number of words share the prefix, and a word's tokens are read off by
stepping back through the nodes.
"""

from __future__ import annotations

import gc
import hashlib
import json
import re
import struct
import unicodedata
from collections.abc import Iterable, Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from subsetsum.llm.common import HELD, SLICE_CHARS, map_batches, text_slices

END = "</w>"
#: White space for str.split() that the vocabulary's splitter takes as symbols.
NEVER = 1 << 60
NOT_SPACE = ("\x1c", "\x1d", "\x1e", "\x1f")


#: A full stop or comma at the end of a chunk that follows another symbol, and so belongs to a run of them.
RUN = re.compile(r"[.,](?<=[^\w\s][.,])[ \n]|[.,](?<=_[.,])[ \n]")


def is_latin(text: str) -> bool:
    if text.isascii():
        return True
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return False
    return True


def byte_symbols() -> list[str]:
    """The public byte-to-character table: printable bytes stand for themselves, the rest follow from U+0100 on."""
    own = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    table, extra = [""] * 256, 0
    for b in range(256):
        if b in own:
            table[b] = chr(b)
        else:
            table[b] = chr(256 + extra)
            extra += 1
    return table


class TrieEncoder:
    """Encoder for a byte-level BPE file with end-of-word marks.

    Words met before are kept in tables of about ``cache_words`` entries: memory is bounded and results don't depend on it.
    """

    def __init__(self, path: str, cache_words: int = 200_000):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.path = path
        self.library = None
        self.prepare(spec["model"])
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names.update({i: t for t, i in self.special.items()})
        self.special_split = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")")
        split = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.words = regex.compile(split)
        self.spaces = regex.compile(r"\s+")
        self.table = {b: c for b, c in enumerate(byte_symbols())}
        self.cache_words = cache_words
        self.newer: dict[str, bool] = {}
        self.ids: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.known: dict[str, bytes] = {}

    # -- words -------------------------------------------------------------------------------------------------
    def prepare(self, model: dict) -> None:
        """The tables that ``encode_words`` reads."""
        self.vocab: dict[str, int] = model["vocab"]
        self.names = {i: t for t, i in self.vocab.items()}
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.ranks: dict[tuple[int, int], int] = {}
        #: For a token: itself and the parts at its left (right) edge from the smallest up, each with the rank that absorbs it.
        self.left_edge: dict[int, list[tuple[int, int]]] = {i: [(i, NEVER)] for i in self.names}
        self.right_edge: dict[int, list[tuple[int, int]]] = {i: [(i, NEVER)] for i in self.names}
        made = {i for t, i in self.vocab.items() if len(t.removesuffix(END) or t) == 1}
        for rank, (x, y) in enumerate(merges):
            i, j, k = self.vocab[x], self.vocab[y], self.vocab[x + y]
            self.ranks[i, j] = rank
            if k not in made and i in made and j in made and self.apart(i, j, rank):
                made.add(k)
                self.left_edge[k] = [*self.left_edge[i][:-1], (i, rank), (k, NEVER)]
                self.right_edge[k] = [*self.right_edge[j][:-1], (j, rank), (k, NEVER)]
        self.sizes = {i: len(t.removesuffix(END) or t) for i, t in self.names.items()}
        self.build_matcher(made)
        self.pairs: dict[int, dict[int, bool]] = {}
        self.missed = 0

    def build_matcher(self, made: set[int]) -> None:
        """Aho-Corasick automaton of the tokens that the merges do make: for a path, the tokens that end it, longest first.

        A word's last symbol carries the end mark and is a symbol of its own.
        """
        goto: list[dict[str, int]] = [{}]
        outs: list[tuple[tuple[int, int], ...]] = [()]
        for i in sorted(made):
            name = self.names[i]
            base = name.removesuffix(END) or name
            at = 0
            for c in (base if base == name else [*base[:-1], base[-1] + END]):
                if c not in goto[at]:
                    goto[at][c] = len(goto)
                    goto.append({})
                    outs.append(())
                at = goto[at][c]
            outs[at] = ((len(base), i),)
        fail = [0] * len(goto)
        queue = list(goto[0].values())
        for at in queue:
            for c, child in goto[at].items():
                queue.append(child)
                back = fail[at]
                while back and c not in goto[back]:
                    back = fail[back]
                fail[child] = goto[back].get(c, 0)
                outs[child] += outs[fail[child]]
        self.goto, self.outs, self.fail = goto, outs, fail

    def step(self, at: int, c: str) -> int:
        """Transition by way of the failure links, kept for the next time."""
        back = at
        while back and c not in self.goto[back]:
            back = self.fail[back]
        to = self.goto[back].get(c)
        if to is None:
            raise ValueError(f"no token holds {c!r}")
        self.goto[at][c] = to
        return to

    def symbols(self, word: str) -> str:
        if word.isascii() and word.isprintable():
            return word
        return word.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.table)

    def apart(self, left: int, right: int, below: int = NEVER) -> bool:
        """Whether no merge of rank under ``below`` crosses the border of ``left`` and ``right``.

        Ranks rise during the merge procedure, so a part at the border is there until the rank that absorbs it; the
        two parts that meet merge if their own rank comes first (on equal ranks, what lies further left).
        """
        xs, ys = self.right_edge[left], self.left_edge[right]
        i = j = 0
        while True:
            (x, x_until), (y, y_until) = xs[i], ys[j]
            rank = self.ranks.get((x, y), NEVER)
            if rank < below and rank < x_until and rank <= y_until:
                return False
            if x_until == NEVER and y_until == NEVER:
                return True
            if x_until <= y_until:
                i += 1
            else:
                j += 1

    def encode_words(self, words: Iterable[str]) -> dict[str, bytes]:
        """Ids of each distinct word (given in byte symbols).

        Sorted words are the depth-first order of their trie: what the stack holds up to the prefix shared with the
        word before stays, the rest is one new branch. A trie node holds its place in the token automaton and the
        last token of its prefix.
        """
        out: dict[str, bytes] = {}
        goto, outs, size, step, apart = self.goto, self.outs, self.sizes, self.step, self.apart
        if self.missed > 1_000_000:
            self.pairs.clear()
            self.missed = 0
        pairs = self.pairs
        one = struct.Struct("<I").pack
        places, last = [0], [-1]
        before = ""
        for w in sorted(words):
            n, k = len(w) - 1, 0
            most = min(n, len(last) - 1)
            while k < most and w[k] == before[k]:
                k += 1
            del places[k + 1 :], last[k + 1 :]
            at = places[k]
            for i in range(k, n + 1):
                c = w[i] if i < n else w[i] + END
                to = goto[at].get(c)
                at = step(at, c) if to is None else to
                end = i + 1
                for length, token in outs[at]:
                    start = end - length
                    if not start:
                        break
                    left = last[start]
                    try:
                        if pairs[left][token]:
                            break
                    except KeyError:
                        self.missed += 1
                        if pairs.setdefault(left, {}).setdefault(token, apart(left, token)):
                            break
                if i < n:
                    places.append(at)
                    last.append(token)
            before = w
            if not start:
                out[w] = one(token)
                continue
            tokens = [token]
            while start:
                token = last[start]
                tokens.append(token)
                start -= size[token]
            tokens.reverse()
            out[w] = struct.pack(f"<{len(tokens)}I", *tokens)
        return out

    # -- chunks of text between white space --------------------------------------------------------------------
    def of_library(self):
        if self.library is None:
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_file(self.path)
        return self.library

    def normal(self, text: str) -> str:
        """Composed form in lower case. Latin letters up to U+024F are composed already; the rest follows the library's own Unicode tables."""
        if is_latin(text):
            return text.lower()
        if max(text) <= "\u024f":
            return "".join([c.lower() for c in text])
        return self.of_library().normalizer.normalize_str(text)

    def is_symbol(self, char: str) -> bool:
        """Class of a character that is newer than this Python's Unicode tables: what the library takes it for."""
        got = self.newer.get(char)
        if got is None:
            got = self.newer[char] = self.vocab["!" + END] not in self.of_library().encode("!" + char, add_special_tokens=False).ids
        return got

    def split_words(self, text: str) -> list[str]:
        """The file's word pattern."""
        if text.isalpha() and not any(unicodedata.category(c) == "Cn" for c in text):
            return [text]
        if not text.isascii() and any(unicodedata.category(c) == "Cn" for c in text):
            masked = "".join("!" if unicodedata.category(c) == "Cn" and self.is_symbol(c) else c for c in text)
            return [text[m.start() : m.end()] for m in self.words.finditer(masked)]
        return self.words.findall(text)

    def learn(self, chunks: set[str]) -> None:
        """Put the ids of every chunk into the table; a full table becomes the older one, from which entries in use come back."""
        if len(self.ids) + len(chunks) > self.cache_words:
            self.older, self.ids = self.ids, {}
        if len(self.known) > self.cache_words:
            self.known.clear()
        ids, older, known, findall = self.ids, self.older, self.known, self.words.findall
        new = chunks.difference(ids)
        back = [c for c in new if c in older]
        ids.update(zip(back, map(older.__getitem__, back)))
        new.difference_update(back)
        # A chunk of small ASCII letters is a word, and its own byte symbols.
        words = {c for c in new if c.isalpha() and c.isascii() and c.islower()}
        split: list[tuple[str, list[str | int]]] = []
        for c in new.difference(words):
            low = c.lower()
            if low.isascii() and low.isprintable() and "<|" not in low:
                parts = [low] if low.isalpha() else findall(low)
            else:
                parts = [self.symbols(low)] if low.isalpha() and is_latin(c) else []
                for piece in () if parts else (self.special_split.split(c) if "<|" in c else (c,)):
                    if piece in self.special:
                        parts.append(self.special[piece])
                    elif piece:
                        parts += map(self.symbols, self.split_words(self.normal(piece)))
            split.append((c, parts))
        plain = words.copy()
        for _, parts in split:
            words.update(parts)
        known.update(self.encode_words([w for w in words if w not in known and w.__class__ is str]))
        ids.update(zip(plain, map(known.__getitem__, plain)))
        for c, parts in split:
            ids[c] = known[parts[0]] if len(parts) == 1 and parts[0].__class__ is str else b"".join([known[p] if p.__class__ is str else p.to_bytes(4, "little") for p in parts])

    def chunks(self, text: str) -> list[str]:
        """Parts of a text that are encoded each by itself: between white space, and full stops and commas apart from the words they end.

        Latin-1 text is composed already and its lower case goes by single characters, so it is lowered as a whole. Runs of several symbols are one word and
        must stay together; a text where one ends so is parted at white space only.
        """
        if any(c in text for c in NOT_SPACE):
            return [c for c in self.spaces.split(text) if c]
        if "<|" in text or not is_latin(text):
            return text.split()
        text = text.lower()
        if not RUN.search(text):
            for p in ".,":
                text = text.replace(f"{p} ", f" {p} ").replace(f"{p}\n", f" {p}\n")
        return text.split()

    def encode_slices(self, texts: list[str]) -> Iterator[list[bytes]]:
        """Ids of each text as little-endian unsigned 32-bit integers, in slices, a list of them for each text."""
        held: list[list[list[str]]] = []
        size = 0

        def flush() -> Iterator[list[bytes]]:
            self.learn(set().union(*(s for t in held for s in t)))
            get = self.ids.__getitem__
            for t in held:
                yield [b"".join(map(get, s)) for s in t]

        for text in texts:
            if len(text) > SLICE_CHARS:
                yield from flush() if held else ()
                held, size = [], 0
                out = []
                for s in text_slices(text):
                    c = self.chunks(s)
                    self.learn(set(c))
                    out.append(b"".join(map(self.ids.__getitem__, c)))
                yield out
                continue
            held.append([self.chunks(text)])
            size += len(text)
            if size > 2 * SLICE_CHARS:
                yield from flush()
                held, size = [], 0
        if held:
            yield from flush()

    def encode(self, text: str) -> bytes:
        return b"".join(next(self.encode_slices([text])))

    def decode(self, ids: bytes) -> str:
        """The file names no decoder, so tokens are joined by one space, special ones included."""
        names = self.names
        return " ".join([names[i] for i in memoryview(ids).cast("I")])


class LibraryEncoder(TrieEncoder):
    """The same ids with the library's model for each distinct word, where ids are wanted and not the trie: half the time a word and none of the trie's tables."""

    def __init__(self, path: str, cache_words: int = 120_000):
        super().__init__(path, cache_words)

    def prepare(self, model: dict) -> None:
        self.vocab = {"!" + END: model["vocab"]["!" + END]}
        self.names = {}

    def rest(self) -> None:
        """Drop the words met so far: what runs next in this worker needs the memory, and common words are soon there again."""
        for table in (self.ids, self.older, self.known, self.newer):
            table.clear()

    def encode_words(self, words: Iterable[str]) -> dict[str, bytes]:
        tokenize = self.of_library().model.tokenize
        out: dict[str, bytes] = {}
        for w in words:
            tokens = [t.id for t in tokenize(w)]
            out[w] = struct.pack(f"<{len(tokens)}I", *tokens)
        return out

    def decode(self, ids: bytes) -> str:
        return self.of_library().decode(list(memoryview(ids).cast("I")), skip_special_tokens=False)


_ENCODERS: dict[tuple[str, type[TrieEncoder]], TrieEncoder] = {}
HELD["encoders"] = _ENCODERS.clear


def rest() -> None:
    for e in _ENCODERS.values():
        if isinstance(e, LibraryEncoder):
            e.rest()


def encoder(path: str, kind: type[TrieEncoder] = TrieEncoder) -> TrieEncoder:
    """One encoder of a kind for each Python worker and file."""
    if (path, kind) not in _ENCODERS:
        _ENCODERS[path, kind] = kind(path)
        gc.freeze()  # the vocabulary's tables stay: no need to look through them again and again
    return _ENCODERS[path, kind]


def default_vocabulary() -> str:
    from subsetsum import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def encode_documents(docs: DataFrame, path: str | None = None, keep_ids: bool = False) -> DataFrame:
    """Encode and decode ``docs(doc_id, text)``.

    Returns doc_id, n_tokens, ids_sha256, decoded_sha256 and, with ``keep_ids``, ids (array of int) and decoded text.
    Null or empty text: no ids, digest of nothing. Repeated rows give repeated rows; an empty table an empty result;
    other columns are ignored. Very long texts are read in slices between words.
    """
    path = path or default_vocabulary()

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        enc = encoder(path)
        texts = [t or "" for t in batch.column("text").to_pylist()]
        n, hashes, plain, ids, words = [], [], [], [], []
        for parts in enc.encode_slices(texts):
            a, b = hashlib.sha256(), hashlib.sha256()
            for k, p in enumerate(q for q in parts if q):
                a.update(p)
                b.update((" " * (k > 0) + enc.decode(p)).encode("utf-8"))
            n.append(sum(map(len, parts)) // 4)
            hashes.append(a.hexdigest())
            plain.append(b.hexdigest())
            if keep_ids:
                whole = b"".join(parts)
                ids.append(list(memoryview(whole).cast("I")))
                words.append(enc.decode(whole))
        cols = [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(hashes, pa.string()), pa.array(plain, pa.string())]
        names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
        if keep_ids:
            cols += [pa.array(ids, pa.list_(pa.int32())), pa.array(words, pa.string())]
            names += ["ids", "decoded"]
        return pa.RecordBatch.from_arrays(cols, names)

    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string"
    return map_batches(docs.select("doc_id", "text"), kernel, schema + (", ids array<int>, decoded string" if keep_ids else ""), keeps="encoders")
