"""Token counts: a prefix dynamic programme over a sentencepiece BPE vocabulary.

For a word ``w`` (a maximal run that no vocabulary entry crosses) and each prefix ``w[:i]`` the table keeps the last token of
the prefix's encoding and the number of its tokens. The last token is the only suffix ``t`` of the prefix that may
follow the last token of ``w[:i-len(t)]``, that is, the two encode to themselves when joined. One pass over the word therefore
yields the exact count at *every* prefix; a text's counts are running sums of its words' counts, which answers
truncation and budget questions without encoding again.

Defined results: null text counts as empty; an empty text has 0 tokens and 0 bytes; a word of any length needs memory in proportion to it; repeated rows give repeated rows; other columns
of the input are ignored.
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import collector_paused, map_texts, slices, table

SPACE = "▁"
#: Bytes of text that are counted together.
TEXT_BYTES = 3 << 20
#: Cached words of a worker process; beyond that the cache starts anew (bounded memory, same results).
WORD_CACHE = 1_000_000
#: Kept states of word prefixes in a worker process, bounded in the same way; words of more characters than ``KEPT`` leave none, so either cache is bounded in bytes too.
PREFIX_CACHE, KEPT = 800_000, 40


class PrefixCounter:
    """Exact token counts at prefixes for one sentencepiece BPE model.

    ``prefix_counts(word)[i]`` is the number of tokens of ``word[:i]``, where ``word`` starts with the space mark if a space stood there.
    """

    def __init__(self, model_path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=model_path)
        size = model.get_piece_size()
        plain = [i for i in range(size) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
        self.score = {model.id_to_piece(i): model.get_score(i) for i in plain}
        self.longest = max(map(len, self.score))
        if any(SPACE in p.lstrip(SPACE) for p in self.score):
            raise ValueError("the vocabulary joins characters across a word start; words can't be counted apart")
        self._words: dict[str, int] = {}
        self._pairs: dict[tuple[str, str], bool] = {}
        self._prefixes: dict[str, tuple[int, str]] = {"": (0, "")}
        # A new word starts at a space mark that follows another character.
        self._cut = re.compile(f"{SPACE}+[^{SPACE}]*|[^{SPACE}]+")

    def merge(self, word: str) -> list[str]:
        """The encoding by repeated best merges (highest score, leftmost first); used to compare pairs, and by tests."""
        parts = list(word)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                s = self.score.get(parts[i] + parts[i + 1])
                if s is not None and (best is None or s > best):
                    best, at = s, i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _may_follow(self, left: str, right: str) -> bool:
        known = self._pairs.get((left, right))
        if known is None:
            if len(self._pairs) > 1_000_000:
                self._pairs.clear()
            known = self._pairs[left, right] = left + right not in self.score and self.merge(left + right) == [left, right]
        return known

    def _last(self, word: str, end: int, last_of) -> str | None:
        """The last token of ``word[:end]``: the one suffix in the vocabulary that may follow the last token of what is before it. None if the last character is written as bytes."""
        score, longest, pairs = self.score, self.longest, self._pairs
        if word[end - 1] not in score:
            return None
        for start in range(end - longest if end > longest else 0, end):
            token = word[start:end]
            if token in score:
                if start:
                    before = last_of(start)
                    fits = pairs.get((before, token))
                    if not (self._may_follow(before, token) if fits is None else fits):
                        continue
                return token
        raise AssertionError(f"no encoding of {word[max(0, end - longest) : end]!r}")

    def _state(self, word: str) -> tuple[int, str]:
        """Count and last token of one word's encoding; the states of its prefixes are kept, so words that begin alike share them. Long words are walked without keeping anything."""
        if len(word) > KEPT:
            counts, last = self._walk(word)
            return counts[-1], word[len(word) - last[-1] :]
        states = self._prefixes
        known = states.get(word)
        if known is not None:
            return known
        if len(states) >= PREFIX_CACHE:
            states.clear()
            states[""] = (0, "")
        done = len(word) - 1
        while word[:done] not in states:
            done -= 1
        for end in range(done + 1, len(word) + 1):
            token = self._last(word, end, lambda start: states[word[:start]][1])
            if token is None:  # written as its UTF-8 bytes, and nothing merges with it
                char = word[end - 1]
                states[word[:end]] = (states[word[: end - 1]][0] + len(char.encode("utf-8", "surrogatepass")), char)
            else:
                states[word[:end]] = (states[word[: end - len(token)]][0] + 1, token)
        return states[word]

    def _walk(self, word: str) -> tuple[array, array]:
        """(tokens of every prefix, characters of every prefix' last token), in two arrays: memory grows with the word, time with the word and the longest token."""
        counts, last = array("q", [0]), array("h", [0])
        for end in range(1, len(word) + 1):
            token = self._last(word, end, lambda start: word[start - last[start] : start])
            if token is None:
                counts.append(counts[end - 1] + len(word[end - 1].encode("utf-8", "surrogatepass")))
                last.append(1)
            else:
                counts.append(counts[end - len(token)] + 1)
                last.append(len(token))
        return counts, last

    def prefix_counts(self, word: str) -> list[int]:
        """Tokens of every prefix of a word, the empty one first."""
        return self._walk(word)[0].tolist()

    def words(self, text: str) -> list[str]:
        """The pieces whose encodings are independent, the leading space that the library adds included."""
        return self._cut.findall(SPACE + text.replace(" ", SPACE)) if text else []

    def count(self, text: str) -> int:
        """Tokens of a whole text."""
        return self.count_many([text])[0]

    def count_many(self, texts: list[str]) -> list[int]:
        """Tokens of whole texts; each distinct word of the batch is looked up once."""
        plain = [k for k, t in enumerate(texts) if t and SPACE not in t and "  " not in t and t[0] != " " and t[-1] != " "]
        out = [0] * len(texts)
        own = set(plain)
        for k, t in enumerate(texts):
            if t and k not in own:  # runs of spaces, and space marks inside the text
                out[k] = sum(self._state(w)[0] for w in self.words(t))
        cut = [texts[k].split(" ") for k in plain]
        needed = set().union(*cut)
        cache = self._words
        if len(cache) > WORD_CACHE:
            cache.clear()
        local = dict(zip(needed, map(cache.get, needed), strict=True))
        new = {w: self._state(SPACE + w)[0] for w, n in local.items() if n is None}
        cache.update((w, n) for w, n in new.items() if len(w) < KEPT)
        local.update(new)
        count_of = local.__getitem__
        for k, words in zip(plain, cut, strict=True):
            out[k] = sum(map(count_of, words))
        return out

    def text_counts(self, text: str) -> list[int]:
        """Tokens of every prefix of a text (by characters, the empty prefix first)."""
        out, base = [0], 0
        for k, word in enumerate(self.words(text)):
            inner = self.prefix_counts(word)
            out += [base + n for n in inner[2 if k == 0 else 1 :]]
            base += inner[-1]
        return out

    def longest_prefix(self, text: str, budget: int) -> int:
        """Most characters of ``text`` whose encoding has at most ``budget`` tokens."""
        best, base, at = 0, 0, 0
        for k, word in enumerate(self.words(text)):
            skip = 2 if k == 0 else 1
            for i, n in enumerate(self._walk(word)[0][skip:], at + 1):
                if base + n <= budget:
                    best = i
            at += len(word) + 1 - skip
            base += self._state(word)[0]
        return best


_COUNTERS: dict[str, PrefixCounter] = {}


def counter(model_path: str) -> PrefixCounter:
    """The counter of this process."""
    if model_path not in _COUNTERS:
        _COUNTERS[model_path] = PrefixCounter(model_path)
    return _COUNTERS[model_path]


def count_tokens(docs: DataFrame, model_path: str, limit: int = 4096, budget: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a document: (id, n_bytes, n_tokens, over_limit, fit_chars); ``fit_chars`` is the longest prefix within ``budget`` tokens (null without one)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = counter(model_path)
        for batch in slices(batches, "text", TEXT_BYTES):
            texts = [t or "" for t in batch.column("text").to_pylist()]
            with collector_paused():
                tokens = own.count_many(texts)
            fit = [None if budget is None else (len(t) if n <= budget else own.longest_prefix(t, budget)) for t, n in zip(texts, tokens, strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column("id"), pa.array([len(t.encode("utf-8", "surrogatepass")) for t in texts], pa.int64()), pa.array(tokens, pa.int64()), pa.array([n > limit for n in tokens], pa.bool_()), pa.array(fit, pa.int64())],
                names=[id_col, "n_bytes", "n_tokens", "over_limit", "fit_chars"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    return map_texts(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"`{id_col}` {kind}, n_bytes long, n_tokens long, over_limit boolean, fit_chars long")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact token counts of every whole text of ``documents``."""
    from fuzzygram import _tokenizer_assets

    return count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model")).select("doc_id", "n_bytes", "n_tokens", "over_limit")
