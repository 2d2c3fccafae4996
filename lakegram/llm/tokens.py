"""Token counts with a whole-token shortcut, and ids for packing.

The tokenizer drops white space, splits what is left into letter runs, single digits and symbol runs, and merges
inside each of these pre-tokens only. So a text's tokens are those of its white-space chunks, one after another, and a
chunk's are those of its pre-tokens. Offline, every vocabulary string that can end a word is encoded alone, and
those that give exactly one token are kept: a pre-token in that set counts one without any merging. Only other pre-tokens,
and chunks with characters outside printable ASCII or with a special string, go to the library. Results of chunks are
remembered up to a fixed number.
"""

from __future__ import annotations

import json
import re
import sys
import types
from collections.abc import Iterable, Iterator
from itertools import chain, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakegram.llm.common import documents

#: The tokenizer's pre-token rule for lower-cased ASCII and Latin-1 letters (fixed values: the English clitics).
PRE_TOKEN = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+")
#: UTF-8 of printable ASCII and Latin-1 letters: composed already, lower-cased one by one, and in the rule above.
PLAIN = re.compile(rb"(?:[\x21-\x7e]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf])+")
REMEMBER = 600_000


def default_path(name: str = "word_bpe_49k.json") -> str:
    from lakegram import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: The steps that a file must describe for the rules above to be its own (fixed values).
NORMALIZERS = ["NFC", "Replace", "Lowercase"]
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def require_rule(path: str) -> None:
    """An error unless the file splits texts as this module does: other vocabularies would be counted wrongly."""
    with open(path, encoding="utf-8") as f:
        rule = json.load(f)
    steps = [x["type"] for x in (rule.get("normalizer") or {}).get("normalizers", [])]
    split = [x.get("pattern", {}).get("Regex") for x in (rule.get("pre_tokenizer") or {}).get("pretokenizers", []) if x["type"] == "Split"]
    added = all("<|" in x["content"] for x in rule.get("added_tokens", []))
    if (steps, split, rule["model"].get("end_of_word_suffix"), added, rule.get("truncation"), rule.get("padding")) != (NORMALIZERS, [SPLIT], "</w>", True, None, None):
        raise ValueError(f"{path} does not split texts by the rule that this operator has: its shortcut cannot be proven")


def prove_whole_tokens(path: str) -> frozenset[str]:
    """Vocabulary strings that end a word and encode alone as one token; found by encoding each of them."""
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    ends = [v[:-4] for v in tok.get_vocab() if v.endswith("</w>") and v[:-4].isascii() and PRE_TOKEN.fullmatch(v[:-4])]
    return frozenset(v for v, e in zip(ends, tok.encode_batch(ends, add_special_tokens=False)) if len(e.ids) == 1)


def byte_symbols() -> dict[int, str]:
    """Letter -> the symbols that a byte-level model has for its UTF-8 bytes.

    Printable Latin-1 bytes stand for themselves and the others, in order, for the characters from 256 on.
    """
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    symbol = {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}
    return {c: "".join(symbol[b] for b in chr(c).encode()) for c in range(0xDF, 0x100)}


def loaded(path: str):
    """The tokenizer of a file, loaded once per process: it takes a second, and Spark reuses its Python workers."""
    from tokenizers import Tokenizer

    home = sys.modules.setdefault("lakegram_worker_memory", types.ModuleType("lakegram_worker_memory")).__dict__
    if path not in home:
        home[path] = Tokenizer.from_file(path)
    return home[path]


class ChunkTokens:
    """Counts (or ids) of white-space chunks, remembered; ``whole`` is the proven shortcut set."""

    def __init__(self, path: str, whole: frozenset[str], ids: bool = False):
        self.tok, self.whole, self.ids, self.known = loaded(path), whole, ids, {}
        self.model, self.symbols = self.tok.model, byte_symbols()
        self.packed = [i.to_bytes(4, "little") for i in range(self.tok.get_vocab_size())]

    def _merge(self, piece: str):
        """A plain pre-token by the model alone: what the library does with it after splitting."""
        found = self.model.tokenize(piece if piece.isascii() else piece.translate(self.symbols))
        return b"".join([self.packed[t.id] for t in found]) if self.ids else len(found)

    def _library(self, pieces: list[str]) -> list:
        """Counts or ids of pieces, each on its own; one call per 50,000, as calls cost more than short words."""
        out = []
        for at in range(0, len(pieces), 50_000):
            part = pieces[at : at + 50_000]
            e = self.tok.encode(part, is_pretokenized=True, add_special_tokens=False)
            n = np.bincount(np.asarray(e.word_ids, np.int64), minlength=len(part)).tolist()
            if self.ids:
                raw, end = np.asarray(e.ids, "<u4").tobytes(), 0
                for k in n:
                    out.append(raw[end : end + 4 * k])
                    end += 4 * k
            else:
                out += n
        return out

    def learn(self, chunks: set[bytes]) -> None:
        """Resolve chunks: the shortcut, the model for other plain pre-tokens, the library for the rest."""
        merged: dict[str, object] = {}
        known, ids, other = self.known, self.ids, []

        def piece(p: str):
            r = merged.get(p)
            if r is None:
                r = merged[p] = 1 if not ids and p in self.whole else self._merge(p)
            return r

        for c in chunks:
            if c.isalpha():  # ASCII letters: one pre-token
                known[c] = piece(c.decode().lower())
            elif c[:-1].isalpha() and c[-1:] in b".,":  # a word and a symbol run
                known[c] = piece(c[:-1].decode().lower()) + piece(c[-1:].decode())
            elif PLAIN.fullmatch(c) and b"<|" not in c:
                out = [piece(p) for p in PRE_TOKEN.findall(c.decode().lower())]
                known[c] = b"".join(out) if ids else sum(out)
            else:
                other.append(c)
        for c, r in zip(other, self._library([c.decode() for c in other])):
            self.known[c] = r

    def batch(self, texts: Iterable[bytes], at_once: int = 50_000) -> Iterator[list]:
        """For each UTF-8 text the results of its chunks, in order; chunks are split for about ``at_once`` at a time."""
        held: list[list[bytes]] = []
        n = 0
        for t in texts:
            held.append(t.split())
            n += len(held[-1])
            if n >= at_once:
                yield from self._resolve(held)
                held, n = [], 0
        yield from self._resolve(held)

    def _resolve(self, held: list[list[bytes]]) -> Iterator[list]:
        chunks = list(chain.from_iterable(held))
        found = list(map(self.known.get, chunks))
        if gaps := [i for i, r in enumerate(found) if r is None]:
            new = {chunks[i] for i in gaps}
            if len(self.known) + len(new) > REMEMBER:  # the first half holds the frequent ones
                for c in list(islice(self.known, REMEMBER // 2, None)):
                    del self.known[c]
            self.learn(new)
            for i in gaps:
                found[i] = self.known[chunks[i]]
        at = 0
        for part in held:
            yield found[at : at + len(part)]
            at += len(part)


def count_tokens(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, limit: int = 2048) -> DataFrame:
    """One row per input row: doc_id, n_bytes, n_tokens, over_limit.

    Null texts count as empty (0 tokens, 0 bytes). Special strings inside texts are special tokens, as the
    library's default has it. Repeated rows give a row each; extra columns are ignored.
    """
    path = path or default_path()
    require_rule(path)
    whole = prove_whole_tokens(path)
    d = documents(docs, id_col, text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = ChunkTokens(path, whole)
        for b in batches:
            texts = b.column(1).cast(pa.large_binary()).to_pylist()
            n = [sum(x) for x in tok.batch(texts)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(list(map(len, texts)), pa.int64()), pa.array(n, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    out = d.mapInArrow(run, f"doc_id {d.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)
