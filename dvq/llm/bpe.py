"""BPE encoding and decoding with a trie of the distinct words.

The distinct words of a batch enter a byte trie in sorted order, which is a
depth-first walk of it.  A node is a number; it holds the last token of the
encoding of the prefix that it spells, and its place in an automaton of all
token spellings.  Token sequences of BPE are prefix-closed and are valid exactly
if all neighbours are, so the last token is the one vocabulary entry that ends
the prefix (the automaton lists them) and follows the last token of what is
before it (found on the path).  The state of a prefix is found once and serves
every word that begins with it; a word's last byte carries the end-of-word mark
and so is a child of its own.  Tokens that no merge sequence yields are left
out, and whether two tokens may be neighbours is decided by applying the merges
to the pair, once.

Encoding follows the tokenizer file: special tokens are cut out first, then the
file's normaliser and pre-tokeniser run, and bytes map to the file's printable
alphabet.

Memory: words and the trie are kept from batch to batch within CACHE_BYTES each;
words leave by age (two generations), the trie starts anew.  ``encode``, a stage
among others, has half of that, and all of it goes at the end of a task: an
executor deals its tasks to all worker processes that it has in turn, and these
would hold it in the stages to come.  A text is handled
in parts of about PART_CHARS, cut at blanks; a word, however long, costs a few
bytes for each of its bytes, as nodes below DEEP are not kept.

Cases: a null or empty text has no tokens; very long texts and words are encoded
whole; repeated rows are encoded alike; an empty table gives an empty result;
extra columns stay.
"""

from __future__ import annotations

import hashlib
import json
import re
from array import array
from collections import deque

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, functions as F, types as T

from . import kit

CACHE_BYTES = 96 << 20  # of each generation of words, and of the trie
WORD_BYTES, NODE_BYTES = 420, 160  # what a short word and a node cost
DEEP = 256  # bytes of a word whose nodes are kept
PART_CHARS = 1 << 20
END = "</w>"


def byte_alphabet() -> list[str]:
    """The printable character of each byte: bytes that print stand for themselves, the others follow from 256 on."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    out, more = [""] * 256, 256
    for b in range(256):
        if b in shown:
            out[b] = chr(b)
        else:
            out[b], more = chr(more), more + 1
    return out


class Merges:
    """What the merge list says about tokens and pairs of them."""

    def __init__(self, vocabulary: dict[str, int], merges: list) -> None:
        self.rank = {tuple(m) if isinstance(m, list) else tuple(m.split(" ")): i for i, m in enumerate(merges)}
        self.made: dict[str, int] = {}
        self.halves: dict[str, tuple[str, str]] = {}
        for pair, i in self.rank.items():
            token = pair[0] + pair[1]
            if token not in self.made:
                self.made[token], self.halves[token] = i, pair
        self.usable = {t: i for t, i in vocabulary.items() if self._usable(t)}

    def _usable(self, token: str) -> bool:
        """Whether the merges yield the token from its own characters."""
        if token not in self.halves:
            return len(token.removesuffix(END) or token) == 1
        left, right = self.halves[token]
        return self.made.get(left, -1) < self.made[token] > self.made.get(right, -1) and self.neighbours(left, right, self.made[token])

    def neighbours(self, left: str, right: str, below: int = 1 << 60) -> bool:
        """Whether no merge across the border comes before the merges that made both sides.

        The latest merges are undone first; a merge across the border counts if
        it is earlier than all that are undone (one of equal rank if it lies to
        the left of what is undone).
        """
        rank, made, halves = self.rank, self.made, self.halves
        while True:
            across = rank.get((left, right))
            if across is not None and across < below:
                return False
            a, b = made.get(left, -1), made.get(right, -1)
            if a < 0 and b < 0:
                return True
            if a > b:
                below, left = a, halves[left][1]
            else:
                below, right = b + 1, halves[right][0]


class Endings:
    """Automaton of spellings: for each state, the tokens that end there, longest first, as (bytes, id)."""

    def __init__(self, inner: dict[bytes, int], final: dict[bytes, int]) -> None:
        self.step: dict[int, int] = {}
        own: list[list] = [[None, None]]
        for kind, tokens in enumerate((inner, final)):
            for spelled, token in tokens.items():
                s = 0
                for c in spelled:
                    t = self.step.get(s << 8 | c)
                    if t is None:
                        t = self.step[s << 8 | c] = len(own)
                        own.append([None, None])
                    s = t
                own[s][kind] = (len(spelled), token)
        children: list[list[tuple[int, int]]] = [[] for _ in own]
        for key, t in self.step.items():
            children[key >> 8].append((key & 255, t))
        self.back, self.inner, self.final = [0] * len(own), [()] * len(own), [()] * len(own)
        queue = deque([0])
        while queue:
            s = queue.popleft()
            for c, t in children[s]:
                self.back[t] = 0 if s == 0 else self.next(self.back[s], c)
                for kind, lists in enumerate((self.inner, self.final)):
                    rest = lists[self.back[t]]
                    lists[t] = rest if own[t][kind] is None else (own[t][kind], *rest)
                queue.append(t)

    def next(self, s: int, c: int) -> int:
        step, back = self.step, self.back
        while True:
            t = step.get(s << 8 | c)
            if t is not None:
                return t
            if s == 0:
                return 0
            s = back[s]


class WordBpe:
    """BPE over words with an end-of-word mark, from a tokenizers file's text."""

    def __init__(self, spec: str, as_text: bool = False) -> None:
        """as_text: words are kept as ids and tokens joined by blanks, else as ids."""
        from tokenizers import Tokenizer

        d = json.loads(spec)
        model = d["model"]
        self.merges = Merges(model["vocab"], model["merges"])
        self.special = {t["content"]: t["id"] for t in d["added_tokens"]}
        self.by_id = {i: t for t, i in model["vocab"].items()} | {i: t for t, i in self.special.items()}
        self.cut = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        steps = d["pre_tokenizer"]["pretokenizers"]
        pattern = next(p["pattern"]["Regex"] for p in steps if p["type"] == "Split")
        self.pattern = regex.compile(pattern)
        self.normal = Tokenizer.from_str(spec).normalizer
        #: The pattern over lowered Latin-1, where letters, numbers and blanks can be listed; only for the pattern of such files.
        letters, numbers, blanks = "a-zªµºß-öø-ÿ", "0-9²³¹¼½¾", r"\x09-\x0D\x20\x85\xA0"
        known = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
        kinds = [n["type"] for n in (d["normalizer"] or {}).get("normalizers", [])]
        self.simple = re.compile(f"[{letters}]+|'(?:s|t|re|ve|m|ll|d)|[{numbers}]|[^{letters}{numbers}{blanks}]+") if pattern == known and kinds == ["NFC", "Replace", "Lowercase"] else None
        byte_of = {c: b for b, c in enumerate(byte_alphabet())}
        spell = lambda t: bytes(byte_of[c] for c in t)
        self.length: dict[int, int] = {}
        inner, final = {}, {}
        for t, i in self.merges.usable.items():
            marked = t.endswith(END) and t != END
            body = spell(t.removesuffix(END) if marked else t)
            (final if marked else inner)[body] = i
            self.length[i] = len(body)
        self.endings = Endings(inner, final)
        self.whole_texts = any(c.isspace() for t in self.special for c in t)
        self.as_text = as_text
        self.rest()

    def rest(self) -> None:
        """Gives up the words, the trie and the pairs; what is encoded later is the same."""
        self.young: dict = {}
        self.old: dict = {}
        self.held = 0
        self.pairs: dict[int, bool] = {}
        self._plant()
        kit.give_back()

    @property
    def room(self) -> int:
        return CACHE_BYTES if self.as_text else CACHE_BYTES // 2

    def _plant(self) -> None:
        self.child: dict[int, int] = {}
        self.state, self.last = array("i", [0]), array("i", [-1])

    def _fits(self, left: int, right: int) -> bool:
        key = left << 32 | right
        fits = self.pairs.get(key)
        if fits is None:
            if len(self.pairs) * 100 > self.room:
                self.pairs.clear()
            fits = self.pairs[key] = self.merges.neighbours(self.by_id[left], self.by_id[right])
        return fits

    def walk(self, spelled: bytes) -> list[int] | array:
        """Token ids of one word; makes the nodes on its path that are new."""
        child, state, last, length, pairs, fits = self.child, self.state, self.last, self.length, self.pairs.get, self._fits
        inner, step, next_state = self.endings.inner, self.endings.step, self.endings.next
        n, node, k = len(spelled), 0, 0
        path = [-1] if n <= DEEP else array("i", [-1])  # the last token of each prefix
        for c in spelled[: min(n - 1, DEEP)]:
            known = child.get(node << 8 | c)
            if known is None:
                break
            node, k = known, k + 1
            path.append(last[node])
        s = state[node]
        for j in range(k, n - 1):
            c = spelled[j]
            t = step.get(s << 8 | c)
            s = next_state(s, c) if t is None else t
            token = -1
            for size, token in inner[s]:
                if size > j:
                    break
                left = path[j + 1 - size]
                ok = pairs(left << 32 | token)
                if fits(left, token) if ok is None else ok:
                    break
            path.append(token)
            if j < DEEP:
                node = child[node << 8 | c] = len(state)
                state.append(s)
                last.append(token)
        for size, token in self.endings.final[next_state(s, spelled[-1])]:
            if size == n or fits(path[n - size], token):
                break
        # Back from the end: each token ends where the next one starts.
        out, at = [token] if n <= DEEP else array("i", [token]), n - length[token]
        while at:
            token = path[at]
            out.append(token)
            at -= length[token]
        out.reverse()
        return out

    def pieces(self, text: str) -> list:
        """Words (strings) and special ids (numbers) of a text, in order."""
        if self.cut is not None and "<" in text:
            parts = self.cut.split(text)
            if len(parts) > 1:
                out: list = []
                for part in parts:
                    if part in self.special:
                        out.append(self.special[part])
                    elif part:
                        out += self.words(part)
                return out
        return self.words(text)

    def words(self, text: str) -> list[str]:
        if self.simple is not None:
            try:
                if not text.isascii():
                    text.encode("latin-1")
                return self.simple.findall(text.lower())
            except UnicodeEncodeError:
                pass
        return self.pattern.findall(self.normal.normalize_str(text))

    def learn(self, words: list) -> None:
        """Adds words to the young generation: their ids, or how many, the ids as text and the tokens as text."""
        if len(self.state) * NODE_BYTES > self.room:
            self._plant()
        young, by, walk = self.young, self.by_id, self.walk
        for x in sorted(w for w in words if isinstance(w, str)):
            ids = walk(x.encode())
            young[x] = (len(ids), " ".join(map(str, ids)), " ".join([by[i] for i in ids])) if self.as_text else tuple(ids)
            self.held += WORD_BYTES + (8 * len(x) if len(x) > 16 else 0)
        for x in words:
            if not isinstance(x, str):
                young[x] = (1, str(x), by[x]) if self.as_text else (x,)

    def parts(self, text: str):
        """Stretches of a text that can be encoded apart: cut behind a blank or line end."""
        if len(text) <= PART_CHARS or self.whole_texts:
            yield text
            return
        at = 0
        while at < len(text):
            stop = at + PART_CHARS
            if stop < len(text):
                blank, line = text.find(" ", stop), text.find("\n", stop)
                stop = min(x if x >= 0 else len(text) for x in (blank, line)) + 1
            yield text[at:stop]
            at = stop

    def split(self, texts: list[str | None]) -> list[list[tuple]]:
        """The entries of each text's words."""
        rows = [self.pieces(t) if t else [] for t in texts]
        if self.held > self.room:
            self.young, self.old, self.held = {}, self.young, 0
        young, old, new = self.young, self.old, []
        for x in set().union(*rows) - young.keys():
            e = old.get(x)
            if e is None:
                new.append(x)
            else:
                young[x] = e
                self.held += WORD_BYTES
        self.learn(new)
        return [[young[x] for x in r] for r in rows]

    def encode_batch(self, texts: list[str | None]) -> list[np.ndarray]:
        """Ids of each text."""
        out = []
        if any(t and len(t) > PART_CHARS for t in texts):
            for t in texts:
                ids = array("i")
                for p in self.parts(t or ""):
                    for e in self.split([p])[0]:
                        ids.extend(e)
                out.append(np.frombuffer(ids, np.int32) if ids else np.zeros(0, np.int32))
            return out
        return [np.array([i for e in row for i in e], np.int32) for row in self.split(texts)]

    def digests(self, texts: list[str | None]) -> list[tuple[int, str, str]]:
        """Number of tokens, and the SHA-256 of the ids and of the decoded text (as_text only)."""
        long = any(t and len(t) > PART_CHARS for t in texts)
        out = []
        for text, row in zip(texts, [None] * len(texts) if long else self.split(texts)):
            n, one, two = 0, hashlib.sha256(), hashlib.sha256()
            for entries in (self.split([p])[0] for p in self.parts(text or "")) if long else [row]:
                if entries:
                    gap = b" " if n else b""
                    n += sum([e[0] for e in entries])
                    one.update(gap + " ".join([e[1] for e in entries]).encode())
                    two.update(gap + " ".join([e[2] for e in entries]).encode())
            out.append((n, one.hexdigest(), two.hexdigest()))
        return out

    def decode(self, ids) -> str:
        """As a decoder that the file does not have: tokens joined by a blank."""
        by = self.by_id
        return " ".join([by[i] for i in ids if i in by])


def _worker_bpe(spec: str, as_text: bool = False) -> WordBpe:
    """One encoder, with its cache of words, for all tasks of a worker process."""
    import sys
    import types

    store = sys.modules.setdefault("_bpe_of_this_worker", types.ModuleType("_bpe_of_this_worker"))
    if getattr(store, "key", None) != (hash(spec), as_text):
        store.key, store.bpe = (hash(spec), as_text), WordBpe(spec, as_text)
    return store.bpe


def _encoded(spec, text_at: int, names: list[str]):
    def run(batches):
        bpe = _worker_bpe(spec.value)
        try:
            for b in batches:
                column = b.column(text_at)
                for lo, hi, _, _ in kit.chunks(column):
                    ids = bpe.encode_batch(column.slice(lo, hi - lo).to_pylist())
                    at = np.concatenate(([0], np.cumsum([len(x) for x in ids]))).astype(np.int32)
                    lists = pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(ids)))
                    yield pa.RecordBatch.from_arrays([*b.slice(lo, hi - lo).columns, lists], names)
        finally:
            bpe.rest()

    return run


def encode(docs: DataFrame, vocabulary: str, text_col: str = "text", ids_col: str = "token_ids") -> DataFrame:
    """docs with the token ids of each text; vocabulary: path of a tokenizers file, read on the driver."""
    spark = docs.sparkSession
    with open(vocabulary, encoding="utf-8") as f:
        spec = spark.sparkContext.broadcast(f.read())
    (name,) = kit.taken_name(docs, ids_col)
    docs = docs.withColumn(text_col, F.col(text_col).cast("string"))
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.ArrayType(T.IntegerType()))])
    return docs.mapInArrow(_encoded(spec, docs.columns.index(text_col), schema.names), schema)


def decode(tokens: DataFrame, vocabulary: str, ids_col: str = "token_ids", text_col: str = "decoded") -> DataFrame:
    """tokens with the decoded text."""
    spark = tokens.sparkSession
    with open(vocabulary, encoding="utf-8") as f:
        spec = spark.sparkContext.broadcast(f.read())
    (name,) = kit.taken_name(tokens, text_col)
    schema = T.StructType([*tokens.schema.fields, T.StructField(name, T.StringType())])
    at = tokens.columns.index(ids_col)

    def run(batches):
        bpe = _worker_bpe(spec.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([bpe.decode(x or []) for x in b.column(at).to_pylist()], pa.string())], schema.names)

    return tokens.mapInArrow(run, schema)


def _digests(spec):
    def run(batches):
        bpe = _worker_bpe(spec.value, True)
        for b in batches:
            column = b.column(1)
            for lo, hi, _, _ in kit.chunks(column):
                n, one, two = zip(*bpe.digests(column.slice(lo, hi - lo).to_pylist()))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(n, pa.int64()), pa.array(one), pa.array(two)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def default_vocabulary() -> str:
    from dvq import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def bpe_round_trip(spark, sf_dir: str, vocabulary: str | None = None) -> DataFrame:
    """op5 over whole texts of documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", F.col("text").cast("string").alias("text"))
    with open(vocabulary or default_vocabulary(), encoding="utf-8") as f:
        spec = spark.sparkContext.broadcast(f.read())
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.mapInArrow(_digests(spec), f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
