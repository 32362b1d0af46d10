"""BPE encoding and decoding with the files of the tokenizers library.

A word's symbols form a doubly linked list; a heap holds (rank, position, pair) for each adjacent pair.  A
popped entry whose pair no longer stands at its position is stale and skipped.  Words repeat, so each task keeps
a bounded table of words already encoded.  Decoding joins vocabulary strings.

The vocabulary file is read once on the driver and broadcast (its size does not depend on the data).

Defined cases: a null text is empty and gives no ids; the strings of added tokens inside a text become their
ids, as in the library; rows are independent; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import unicodedata

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowbridge.llm.common import table

DEFAULT_FILE = "/opt/tokenizers/word_bpe_49k.json"


def byte_letters() -> list[str]:
    """The printable stand-in of each byte: printable Latin-1 stands for itself, the others take code points from 256 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(others)) for b in range(256)]


class WordBpe:
    """Encoder of one vocabulary: word ends are marked, white space is dropped, case is folded."""

    def __init__(self, spec: str, cache_words: int = 300_000):
        model = json.loads(spec)
        self.vocab = model["model"]["vocab"]
        self.strings = {i: s for s, i in self.vocab.items()}
        merges = (tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["model"]["merges"])
        self.rank = {pair: k for k, pair in enumerate(merges)}
        self.end = model["model"]["end_of_word_suffix"] or ""
        self.letters = byte_letters()
        self.added = {t["content"]: t["id"] for t in model["added_tokens"]}
        self.strings |= {i: s for s, i in self.added.items()}
        self.split_added = regex.compile("(" + "|".join(regex.escape(s) for s in sorted(self.added, key=len, reverse=True)) + ")") if self.added else None
        pattern = next(p for p in model["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")["pattern"]["Regex"]
        # White space by Unicode's property, which also leaves out U+001C to U+001F.
        self.words = regex.compile(pattern.replace(r"[^\s", r"[^\p{White_Space}")).findall
        self.cache_words, self.cache = cache_words, {}

    def merged(self, word: str) -> list[str]:
        """The symbols of one word after all merges, lowest rank first, leftmost first."""
        symbols: list[str | None] = [self.letters[b] for b in word.encode("utf-8", "surrogatepass")]
        symbols[-1] += self.end
        n = len(symbols)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        rank, heap = self.rank, []

        def offer(i: int) -> None:
            j = after[i]
            if j < n and (r := rank.get((symbols[i], symbols[j]))) is not None:
                heapq.heappush(heap, (r, i, symbols[i], symbols[j]))

        for i in range(n - 1):
            offer(i)
        while heap:
            _, i, left, right = heapq.heappop(heap)
            j = after[i]
            if symbols[i] != left or j >= n or symbols[j] != right:
                continue  # stale
            symbols[i], symbols[j] = left + right, None
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
            if before[i] >= 0:
                offer(before[i])
            offer(i)
        return [s for s in symbols if s is not None]

    def pieces(self, word: str) -> list[int]:
        return [self.vocab[s] for s in self.merged(word) if s in self.vocab]

    def folded(self, text: str) -> str:
        # Case is folded letter by letter: no final form of sigma.
        return unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()

    def looked_up(self, word: str) -> tuple[int, str, str, list[int]]:
        """Number of ids, ids as text, strings as text, ids of a word."""
        got = self.cache.get(word)
        if got is None:
            ids = self.pieces(word)
            got = len(ids), " ".join(map(str, ids)), " ".join(self.strings[i] for i in ids), ids
            if len(self.cache) >= self.cache_words:
                self.cache.clear()
            self.cache[word] = got
        return got

    def parts(self, text: str) -> list[tuple[int, str, str, list[int]]]:
        found = []
        for piece in self.split_added.split(text) if self.split_added else [text]:
            if piece in self.added:
                i = self.added[piece]
                found.append((1, str(i), piece, [i]))
            elif piece:
                look = self.looked_up
                found += [look(w) for w in self.words(self.folded(piece))]
        return [p for p in found if p[0]]

    def encode(self, text: str | None) -> list[int]:
        return [i for p in self.parts(text or "") for i in p[3]]

    def decode(self, ids) -> str:
        return " ".join(self.strings[i] for i in ids if i in self.strings)


def tokenizer_spec(path: str | None = None) -> str:
    if path is None:
        try:
            from rowbridge import _tokenizer_assets

            path = _tokenizer_assets.path("word_bpe_49k.json")
        except ImportError:
            path = DEFAULT_FILE
    with open(path, encoding="utf-8") as f:
        return f.read()


def encoded(spark: SparkSession, docs: DataFrame, text: str = "text", path: str | None = None, keep_ids: bool = True) -> DataFrame:
    """docs with n_tokens, ids (if kept), ids_sha256, decoded (if kept) and decoded_sha256."""
    shared = spark.sparkContext.broadcast(tokenizer_spec(path))
    out = {"n_tokens": (T.LongType(), pa.int64()), "ids_sha256": (T.StringType(), pa.string()), "decoded_sha256": (T.StringType(), pa.string())}
    if keep_ids:
        out |= {"ids": (T.ArrayType(T.IntegerType()), pa.list_(pa.int32())), "decoded": (T.StringType(), pa.string())}
    rest = [c for c in docs.columns if c not in out]
    docs = docs.select(*rest)
    schema = T.StructType([*docs.schema.fields, *(T.StructField(k, v[0]) for k, v in out.items())])

    def run(batches):
        bpe, sha = WordBpe(shared.value), hashlib.sha256
        for b in batches:
            cols: dict = {k: [] for k in out}
            for t in b.column(text).to_pylist():
                parts = bpe.parts(t or "")
                decoded = " ".join([p[2] for p in parts])
                cols["n_tokens"].append(sum([p[0] for p in parts]))
                cols["ids_sha256"].append(sha(" ".join([p[1] for p in parts]).encode()).hexdigest())
                cols["decoded_sha256"].append(sha(decoded.encode()).hexdigest())
                if keep_ids:
                    cols["ids"].append([i for p in parts for i in p[3]])
                    cols["decoded"].append(decoded)
            yield pa.RecordBatch.from_arrays([*b.columns, *(pa.array(cols[k], out[k][1]) for k in out)], names=[*b.schema.names, *out])

    return docs.mapInArrow(run, schema)


def op7_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = encoded(spark, table(spark, sf_dir, "documents").select("doc_id", "text"), keep_ids=False)
    return out.select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
