"""SentencePiece encoding and decoding by Viterbi over words that share prefixes.

A text is marked as the library marks it: blanks become U+2581 and one more
stands in front. No piece has the mark after another character, so the best
path of a text is that of its marked words, one after the other. The distinct
words of a block of texts are sorted, which lays them out as the depth-first
order of their trie: from one word to the next, the forward scores of the
common prefix stay and only the rest is computed.

The pieces and scores are those of the model file. The file at hand was trained
for merges; here its scores serve as the weights of a best-sum path, so its ids
need not be those that merging gives. A character that no piece covers becomes
its UTF-8 bytes, as does a literal U+2581, after which the next word goes its
way without a mark; decoding gives the text back exactly.

Rows: a null text gives null ids, an empty text an empty list. A very long word
or text takes time and memory in proportion to its length. Ties: of equal sums
the longer last piece wins. Repeated rows get equal results; an empty table an
empty result. Only doc_id and text are read.
Blocks are bounded by ``BLOCK`` characters or one text, the cache by ``CACHE``
words; neither changes a result.
"""

from __future__ import annotations

import hashlib
import re
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm.common import table

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK, BLOCK, CACHE, KEEP, HOLD = "▁", 1_000_000, 250_000, 64, 256
_WORDS = re.compile(f"{MARK}+[^{MARK}]*|[^{MARK}]+")


class Model:
    """Pieces and scores of a model file; small and of fixed size, so it is broadcast."""

    def __init__(self, path: str = MODEL):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        ids = range(sp.vocab_size())
        self.pieces = [sp.id_to_piece(i) for i in ids]
        self.byte = {int(self.pieces[i][3:-1], 16): i for i in ids if sp.is_byte(i)}
        self.raw = {i: b for b, i in self.byte.items()}
        self.special = {i for i in ids if sp.is_control(i) or sp.is_unknown(i)}
        self.plain = ["" if i in self.special else p.replace(MARK, " ") for i, p in enumerate(self.pieces)]
        self.score = {self.pieces[i]: (sp.get_score(i), i) for i in ids if i not in self.raw and i not in self.special}
        if bad := [p for p in self.score if MARK in p.lstrip(MARK)]:
            raise ValueError(f"pieces go on after a mark inside: {bad[:3]}")
        self.names = np.array(self.plain, object)
        self.is_raw = np.zeros(len(self.pieces), bool)
        self.is_raw[list(self.raw)] = True
        self.unknown = min(s for s, _ in self.score.values()) - 10
        self.tree: tuple = ({}, None, b"")  # what may follow, score and id of the piece that ends here
        for piece in sorted(self.score):
            node = self.tree[0]
            for c in piece[:-1]:
                node = node.setdefault(c, ({}, None, b""))[0]
            score, i = self.score[piece]
            node[piece[-1]] = (node[piece[-1]][0] if piece[-1] in node else {}, score, _four(i))

    def best(self, words: list[str], lead: str = MARK) -> dict[str, bytes]:
        """Ids, four bytes each, of the best path of ``lead`` and each word; words are
        sorted here. Of equal sums the longer last piece wins.

        A place in the word has its best sum, the place before its last piece, that
        piece's ids, and the pieces under way: where each began and its place in the
        tree of pieces. The path is read off backwards, so a place holds no more
        than that however long the word; the pieces under way are kept for the first
        ``HOLD`` places alone, beyond which words share nothing.
        """
        out: dict[str, bytes] = {}
        tree, single, lost, byte = self.tree, self.score, self.unknown, self.byte
        total, step, way = [0.0], [(0, b"")], [[(0, tree)]]
        before = ""
        for word in sorted(words):
            k = 0
            for a, b in zip(before[:HOLD], word):
                if a != b:
                    break
                k += 1
            at = k + len(lead) + 1 if out else 1
            del total[at:], step[at:], way[at:]
            end = at - 1
            for c in word[k:] if out else lead + word:  # the lead is gone through once
                top, on, back, path = None, [], end, b""
                for start, node in way[end]:
                    if c in node[0]:
                        node = node[0][c]
                        on.append((start, node))
                        if node[1] is not None:
                            s = node[1] + total[start]
                            if top is None or s > top:
                                top, back, path = s, start, node[2]
                if c not in single and (top is None or total[end] + lost > top):
                    top, back = total[end] + lost, end
                    path = b"".join(_four(byte[x]) for x in c.encode("utf-8", "surrogatepass"))
                if end > HOLD + 1:
                    way[end] = None
                end += 1
                total.append(top)
                step.append((back, path))
                on.append((end, tree))
                way.append(on)
            path = []
            while end:
                end, last = step[end]
                path.append(last)
            out[word] = b"".join(reversed(path))
            before = word
        return out

    def decode(self, ids: list[int] | np.ndarray | None) -> str | None:
        if ids is None:
            return None
        at = np.asarray(ids, np.int64)
        if not self.is_raw[at].any():
            text = "".join(self.names[at].tolist())
            return text[1:] if text.startswith(" ") else text
        out, run = [], bytearray()
        for i in at.tolist():
            if i in self.raw:
                run.append(self.raw[i])
                continue
            if run:
                out.append(run.decode("utf-8", "surrogatepass"))
                run = bytearray()
            out.append(self.plain[i])
        if run:
            out.append(run.decode("utf-8", "surrogatepass"))
        text = "".join(out)
        return text[1:] if text.startswith(" ") else text


def _four(i: int) -> bytes:
    return i.to_bytes(4, "little")


def marked(text: str) -> list[str]:
    """The marked words of a text without literal marks, each less its first mark."""
    if not text:
        return []
    words = text.split(" ")
    if "" in words:
        return [w[1:] for w in _WORDS.findall(MARK + text.replace(" ", MARK))]
    return words


class Encoder:
    def __init__(self, model: Model):
        self.model, self.known = model, {}

    def block(self, texts: list[str | None]) -> list[bytes | None]:
        """Ids of some texts, four bytes each; the distinct words not known yet go through the trie together."""
        parts = [None if t is None or MARK in t else marked(t) for t in texts]
        odd = [_split(t) if t is not None and MARK in t else ([], []) for t in texts]
        if len(self.known) > CACHE:
            self.known = {}
        new = set(chain.from_iterable(p for p in parts if p))
        new.update(chain.from_iterable(p for p, _ in odd))
        new.difference_update(self.known)
        found = self.model.best(list(new))
        self.known.update((w, v) for w, v in found.items() if len(w) <= KEEP)
        look = self.known if len(found) <= len(self.known) and all(len(w) <= KEEP for w in new) else {**self.known, **found}
        bare = self.model.best(list({w for _, b in odd for w in b}), "")
        return [b"".join(map(look.__getitem__, p)) if p is not None else self._odd(t, look, bare) for t, p in zip(texts, parts)]

    def _odd(self, text: str | None, look: dict, bare: dict) -> bytes | None:
        """A text with literal marks, which become bytes; a word right after one has no mark of its own."""
        if text is None:
            return None
        mark = b"".join(_four(self.model.byte[x]) for x in MARK.encode())
        out = []
        for k, words in enumerate(_stretches(text)):
            out += [mark] * (k > 0)
            out += [look[w[1:]] if w[0] == MARK else bare[w] for w in words]
        return b"".join(out)


def _stretches(text: str):
    """The words of the stretches between literal marks; the text's own mark stands before the first."""
    for k, part in enumerate(text.split(MARK)):
        yield _WORDS.findall(MARK * (not k) + part.replace(" ", MARK))


def _split(text: str) -> tuple[list[str], list[str]]:
    """Words with a mark, each less its first, and words without."""
    words = list(chain.from_iterable(_stretches(text)))
    return [w[1:] for w in words if w[0] == MARK], [w for w in words if w[0] != MARK]


def blocks(texts, most: int):
    held, n = [], 0
    for t in texts:
        held.append(t.as_py())
        n += len(held[-1] or "")
        if n >= most:
            yield held
            held, n = [], 0
    if held:
        yield held


def encode(docs: DataFrame, path: str = MODEL, digest: bool = False) -> DataFrame:
    """doc_id, ids: array of int; with ``digest`` also decoded_sha256, of the text that the ids were decoded to (null: no text)."""
    model = docs.sparkSession.sparkContext.broadcast(Model(path))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        encoder = Encoder(model.value)
        for b in batches:
            at = 0
            for texts in blocks(b.column(1), BLOCK):
                ids = encoder.block(texts)
                ends = np.cumsum([0, *(len(x or b"") // 4 for x in ids)], dtype=np.int32)
                flat = pa.array(np.frombuffer(b"".join(x for x in ids if x), "<i4"))
                found = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat, mask=pa.array([x is None for x in ids]))
                cols = [b.column(0).slice(at, len(ids)), found]
                if digest:
                    cols.append(pa.array([None if x is None else _sha(encoder.model.decode(np.frombuffer(x, "<i4"))) for x in ids], pa.string()))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "ids", "decoded_sha256"][:len(cols)])
                at += len(ids)

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, ids array<int>{', decoded_sha256 string' * digest}")


def _sha(text: str) -> str:
    return hashlib.sha256(text.encode("utf-8", "surrogatepass")).hexdigest()


def decode(tokens: DataFrame, path: str = MODEL) -> DataFrame:
    """doc_id, text of (doc_id, ids)."""
    model = tokens.sparkSession.sparkContext.broadcast(Model(path))
    kind = tokens.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for b in batches:
            text = [model.value.decode(x.values.to_numpy()) if x.is_valid else None for x in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(text, pa.string())], names=["doc_id", "text"])

    return tokens.select("doc_id", "ids").mapInArrow(run, f"doc_id {kind}, text string")


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids, and the SHA-256 of the text that they decode to (null: no text): equal to that of the document's text."""
    tokens = encode(table(spark, sf_dir, "documents"), digest=True)
    return tokens.select("doc_id", F.when(F.col("ids").isNull(), 0).otherwise(F.size("ids")).cast("long").alias("n_tokens"), "ids", "decoded_sha256")
