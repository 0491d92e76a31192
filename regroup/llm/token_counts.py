"""Token counts (1): trie-shared dynamic programming under a unigram model.

A text is cut into pre-tokens that tile it: a run of bytes that are not ASCII white space, with the one space before it if there is
one, or a single other white-space byte; a text that begins with a word is read as if a space stood before it. The distinct
pre-tokens of a batch of texts are inserted in a trie. Its nodes are visited in depth-first order, each prefix once, and a node's
forward score is the best sum of piece scores over all ways to cut the prefix into vocabulary pieces; it
needs only the scores on the path above. At a terminal node the number of pieces of the best way is stored (the first found by longest
last piece wins ties). A document's count is the sum over its pre-tokens.

The vocabulary is a public one, given by path, never trained: its pieces in file order. A vocabulary that ranks its pieces (scores
that are minus the rank) has no unigram probabilities; they are taken from the rank by Zipf's law: log p = -log(rank + 1) - log H.
A character that no piece covers costs one piece per UTF-8 byte, as in byte fallback, at a score below every piece's.

Cases: null or empty text has no pre-tokens and no tokens; equal rows get equal counts; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.llm.textkit import IS_SPACE, slices, utf8

#: Distinct pre-tokens that a task remembers between batches; when full it starts anew.
REMEMBERED = 400_000
GAP = "▁"


def default_vocabulary() -> str:
    from regroup import _tokenizer_assets

    return str(_tokenizer_assets.path("piece_bpe_32k.model"))


def read_pieces(path: str) -> dict[str, float]:
    """piece -> log probability, of a SentencePiece model file; control, unknown, byte and unused pieces are left out."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    plain = [i for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
    scores = {model.id_to_piece(i): model.get_score(i) for i in plain}
    ranked = sum(1 for s in scores.values() if s <= -1e8 or s == int(s)) > 0.99 * len(scores)
    if not ranked:
        return scores
    order = sorted((p for p, s in scores.items() if s > -1e8), key=lambda p: (-scores[p], p))
    norm = math.log(sum(1 / (r + 1) for r in range(len(order))))
    return {p: -math.log(r + 1) - norm for r, p in enumerate(order)}


class UnigramTrie:
    """Terminal token counts of pre-tokens, with the forward scores of shared prefixes computed once."""

    def __init__(self, pieces: dict[str, float]):
        self.pieces = pieces
        self.widest = max(map(len, pieces), default=1)
        self.floor = min(pieces.values(), default=0.0) - 10.0
        self.terminal: dict[str, int] = {}
        self.nodes = 0

    def insert(self, words: list[str]) -> None:
        """Visit the trie of words depth first: in sorted order, the path shared with the word before keeps its scores."""
        pieces, widest, floor = self.pieces, self.widest, self.floor
        score, count, before = [0.0], [0], ""
        for word in sorted(words):
            shared = 0
            for a, b in zip(before, word, strict=False):
                if a != b:
                    break
                shared += 1
            del score[shared + 1 :], count[shared + 1 :]
            for end in range(shared + 1, len(word) + 1):
                size = len(word[end - 1].encode())
                best, tokens = score[end - 1] + floor * size, count[end - 1] + size
                for begin in range(max(0, end - widest), end):
                    own = pieces.get(word[begin:end])
                    if own is not None and score[begin] + own > best:
                        best, tokens = score[begin] + own, count[begin] + 1
                score.append(best)
                count.append(tokens)
                self.nodes += 1
            self.terminal[word] = count[len(word)]
            before = word

    def counts(self, words: list[str]) -> np.ndarray:
        if len(self.terminal) + len(words) > REMEMBERED:
            self.terminal = {}
        new = [w for w in words if w not in self.terminal]
        self.insert(new)
        return np.fromiter((self.terminal[w] for w in words), np.int64, len(words))


def pre_tokens(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each pre-token begins, and how many each text has."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(len(off) - 1, np.int64)
    space = IS_SPACE[raw]
    head = np.zeros(len(raw), bool)
    head[off[:-1][np.diff(off) > 0]] = True
    after_plain = np.zeros(len(raw), bool)
    after_plain[1:] = raw[:-1] == 32
    after_space = np.zeros(len(raw), bool)
    after_space[1:] = space[:-1]
    begins = head | space | (after_space & ~after_plain)
    at = np.flatnonzero(begins)
    return at, np.diff(np.searchsorted(at, off))


def token_counts(docs: DataFrame, pieces: dict[str, float], doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_tokens, n_pretokens."""

    def run(batches):
        trie = UnigramTrie(pieces)
        for whole in batches:
            for batch in slices(whole, most_bytes=8 << 20):
                raw, off = utf8(batch.column(1))
                at, per = pre_tokens(raw, off)
                words = pa.StringArray.from_buffers(len(at), pa.py_buffer(np.append(at, len(raw)).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(raw)))
                coded = words.dictionary_encode()
                own = [w.replace(" ", GAP) for w in coded.dictionary.to_pylist()]
                each = trie.counts(own)[coded.indices.to_numpy()] if len(at) else np.zeros(0, np.int64)
                # a word that begins a text has no space before it, but counts as if it had
                full = np.flatnonzero(np.diff(off) > 0)
                firsts = np.searchsorted(at, off[full])
                led = ~IS_SPACE[raw[off[full]]] if len(raw) else np.zeros(0, bool)
                code = coded.indices.to_numpy()[firsts[led]] if len(at) else np.zeros(0, np.int64)
                each = each.copy()
                each[firsts[led]] = trie.counts([GAP + own[c] for c in code]) if len(code) else 0
                doc = np.repeat(np.arange(len(per)), per)
                total = np.bincount(doc, each, len(per)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(total), pa.array(per)], ["doc_id", "n_tokens", "n_pretokens"])

    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return own.mapInArrow(run, "doc_id long, n_tokens long, n_pretokens long")
