"""Token counts by a unigram model, with dynamic programming shared over a trie.

A pre-token (a white-space separated word with a leading word mark) is split in the
pieces of greatest total log-probability; what no piece covers falls back to its
UTF-8 bytes.  The best score of a prefix depends on the prefix alone, so distinct
pre-tokens go into a trie whose nodes hold the forward score and the piece count of
their prefix: a shared prefix is computed once, and the node where a pre-token ends
holds its count.

Every task counts its own texts with its own trie, so nothing shuffles.  Trie and
word cache are dropped when they reach ``MOST_NODES``, and words of more than
``LONG_WORD`` letters are split in a rolling window of the longest piece without being
stored; both bound memory and change no count.

The pieces are those of a public vocabulary file; their probabilities follow from
their rank (1 / (rank + ``RANK_OFFSET``), normalised), so nothing is trained.

Defined results: null, empty and blank texts have 0 words and 0 tokens; words split
at Unicode white space; a draw between splits takes the fewer pieces; repeated
rows count alike; texts and words of any length are counted whole; an empty table
gives an empty result; extra columns pass through.
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame

from netrecur.llm.common import annotate, table, thin
from netrecur.llm.encoders import public_path

WORD_MARK = "▁"
RANK_OFFSET = 10.0
BYTE_PENALTY = 2.0
MOST_NODES = 600_000
#: Longer words are rare; they are split on their own and neither stored nor shared.
LONG_WORD = 64


def vocabulary(path: str) -> dict[str, float]:
    """Log-probability of every ordinary piece of a sentencepiece file, by rank."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    pieces = [model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
    total = sum(1 / (r + RANK_OFFSET) for r in range(len(pieces)))
    return {p: -math.log((r + RANK_OFFSET) * total) for r, p in enumerate(pieces)}


class PieceTrie(dict):
    """Pre-token to the pieces of its best split; what is missing is inserted in the trie.

    As a dictionary, so that counting a text of known words is one pass of look-ups.
    """

    def __init__(self, pieces: dict[str, float]):
        self.pieces = pieces
        #: Ends of pieces: the search for pieces that end somewhere stops where none can.
        self.tails = {p[i:] for p in pieces for i in range(len(p))}
        self.longest = max(map(len, pieces), default=0)
        #: A byte costs more than the rarest piece, so pieces win wherever they fit.
        self.byte_score = min(pieces.values(), default=0.0) - BYTE_PENALTY
        self.forget()

    def forget(self) -> None:
        self.clear()
        self.next: dict[tuple[int, str], int] = {}
        self.score, self.count = [0.0], [0]

    def __missing__(self, word: str) -> int:
        if len(word) > LONG_WORD:
            return self._rolled(word)
        if len(self.score) > MOST_NODES or len(self) > MOST_NODES:
            self.forget()
        n = self[word] = self._insert(WORD_MARK + word)
        return n

    def _rolled(self, word: str) -> int:
        """A long word's pieces; only the scores of as many letters back as the longest piece has are held."""
        word, pieces, tails, ring = WORD_MARK + word, self.pieces, self.tails, self.longest + 1
        score, count = [0.0] * ring, [0] * ring
        for end in range(1, len(word) + 1):
            width = len(word[end - 1].encode(errors="surrogatepass"))
            at = (end - 1) % ring
            best, fewest = score[at] + width * self.byte_score, count[at] + width
            for start in range(end - 1, max(-1, end - ring), -1):
                part = word[start:end]
                if part not in tails:
                    break
                own = pieces.get(part)
                if own is not None:
                    at = start % ring
                    total = score[at] + own
                    if total > best or total == best and count[at] + 1 < fewest:
                        best, fewest = total, count[at] + 1
            score[end % ring], count[end % ring] = best, fewest
        return count[len(word) % ring]

    def _insert(self, word: str) -> int:
        """Computes only the part of the path that no earlier word shares."""
        node, path, step, score, count, pieces, tails = 0, [0], self.next, self.score, self.count, self.pieces, self.tails
        for end in range(1, len(word) + 1):
            letter = word[end - 1]
            below = step.get((node, letter))
            if below is None:
                width = len(letter.encode(errors="surrogatepass"))
                best, fewest = score[path[-1]] + width * self.byte_score, count[path[-1]] + width
                for start in range(end - 1, -1, -1):
                    part = word[start:end]
                    if part not in tails:
                        break
                    own = pieces.get(part)
                    if own is not None:
                        at = path[start]
                        total = score[at] + own
                        if total > best or total == best and count[at] + 1 < fewest:
                            best, fewest = total, count[at] + 1
                below = step[node, letter] = len(score)
                score.append(best)
                count.append(fewest)
            node = below
            path.append(node)
        return count[node]


_TRIES: dict[str, PieceTrie] = {}


def trie(path: str) -> PieceTrie:
    if path not in _TRIES:
        _TRIES[path] = PieceTrie(vocabulary(path))
    return _TRIES[path]


def count_tokens(docs: DataFrame, vocabulary_path: str) -> tuple[DataFrame, list[str]]:
    """``docs`` with the words and tokens of each text, and the names of these columns."""

    def compute(batch):
        counter, words, tokens = trie(vocabulary_path), [], []
        for text in batch.column("text").to_pylist():
            parts = (text or "").split()
            words.append(len(parts))
            tokens.append(sum(map(counter.__getitem__, parts)))
        return [pa.array(words, pa.int64()), pa.array(tokens, pa.int64())]

    return annotate(docs, compute, "n_words long, n_tokens long")


def op2_token_counts(spark, sf_dir: str) -> DataFrame:
    docs = thin(table(spark, sf_dir, "documents"), "doc_id", "text")
    counted, names = count_tokens(docs, public_path("piece_bpe_32k.model"))
    return counted.select("doc_id", *names)
