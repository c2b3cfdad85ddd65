"""Token counts by heap-and-linked-list byte-pair merging.

The vocabulary is a `tokenizers` file whose words end in a marker (lower case, white space dropped). The
count of a word is its number of initial symbols minus the merges applied; token ids are never made.
"""

from __future__ import annotations

import heapq
import json
import unicodedata
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagprobe.llm.common import process_cache

#: Lower-case forms that the vocabulary's library knows and this Python's Unicode tables may not.
NEWER_LOWER = {0x03A3: "\u03c3", 0xA7CB: "\u0264", 0xA7DC: "\u019b"}

#: Words whose counts a worker remembers; beyond that it forgets all and starts anew.
REMEMBERED = 400_000


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    signs = {b: chr(b) for b in plain}
    for b in range(256):
        signs.setdefault(b, chr(256 + len(signs) - len(plain)))
    return [signs[b] for b in range(256)]


class WordMerges(dict):
    """word -> number of tokens, filled on demand."""

    def __init__(self, path: str):
        import regex

        spec = json.load(open(path, encoding="utf-8"))  # noqa: SIM115
        model = spec["model"]
        self.vocab, self.end = model["vocab"], model["end_of_word_suffix"] or ""
        # key: both symbols' ids in one integer; value: rank and the id of the merged symbol
        self.pairs = {}
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.pairs.setdefault(self.vocab[a] << 32 | self.vocab[b], (rank, self.vocab[a + b]))
        signs = byte_alphabet()
        self.first = [self.vocab[s] for s in signs]
        self.last = [self.vocab[s + self.end] for s in signs]
        self.special = regex.compile("|".join(regex.escape(t["content"]) for t in spec["added_tokens"]))
        self.find = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"].replace(r"\s", r"\p{White_Space}")).findall

    def __missing__(self, word: str) -> int:
        n = self.merged(word)
        if len(self) >= REMEMBERED:
            self.clear()
        self[word] = n
        return n

    def merged(self, word: str) -> int:
        raw = word.encode("utf-8", "surrogatepass")
        n = len(raw)
        first, known = self.first, self.pairs.get
        ids = [first[b] for b in raw]
        ids[-1] = self.last[raw[-1]]
        heap = []
        for i in range(n - 1):
            hit = known(ids[i] << 32 | ids[i + 1])
            if hit is not None:
                heap.append((hit[0], i, hit[1]))
        if not heap:
            return n
        heapq.heapify(heap)
        after, before, left = list(range(1, n + 1)), list(range(-1, n - 1)), n
        pop, push = heapq.heappop, heapq.heappush
        while heap:
            rank, i, new = pop(heap)
            j = after[i]
            if ids[i] < 0 or j >= n:
                continue
            hit = known(ids[i] << 32 | ids[j])
            if hit is None or hit[0] != rank:  # one of the two has gone into another symbol since
                continue
            ids[i], ids[j] = new, -1
            left -= 1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                hit = known(new << 32 | ids[k])
                if hit is not None:
                    push(heap, (hit[0], i, hit[1]))
            h = before[i]
            if h >= 0:
                hit = known(ids[h] << 32 | new)
                if hit is not None:
                    push(heap, (hit[0], h, hit[1]))
        return left

    def count(self, text: str) -> int:
        total = 0
        for k, part in enumerate(self.special.split(text)) if "<|" in text else ((0, text),):
            total += k > 0  # the special string before this part
            if not part.isascii():
                part = unicodedata.normalize("NFC", part).translate(NEWER_LOWER)
            total += sum(map(self.__getitem__, self.find(part.lower())))
        return total


def token_counts(docs: DataFrame, path: str | None = None, limit: int = 2048) -> DataFrame:
    """docs(doc_id, text, ...) -> doc_id, n_bytes, n_tokens, over_limit.

    One row for each input row, repeated rows included. A null or empty text has no bytes and no tokens;
    a null doc_id stays null; further columns are not read. Texts are counted whole, whatever their length.
    """

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from dagprobe import _tokenizer_assets

        at = path or _tokenizer_assets.path("word_bpe_49k.json")
        merges = process_cache(f"merges:{at}", lambda: WordMerges(at))
        for batch in batches:
            texts = batch.column("text")
            tokens, sizes = [], []
            for cell in texts:
                text = cell.as_py() or ""
                sizes.append(len(text.encode()))
                tokens.append(merges.count(text))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(tokens, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(counted, "doc_id long, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
