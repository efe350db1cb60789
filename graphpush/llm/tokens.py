"""Token counts by prefix dynamic programming over a byte-level BPE vocabulary.

For one pre-token, ``last[i]`` is the token that ends the encoding of its first
``i`` bytes and ``count[i]`` the number of tokens of that encoding: the last token
``t`` of a prefix is the one that, put after the last token of what stands before
it, merges to exactly those two. The counts at all character ends of a pre-token
are kept, and with them the count at every prefix of a text is stored: a cut inside a
pre-token leaves its beginning as a pre-token, but for white space before a cut,
which is one pre-token from its first character on, and contractions. Truncation
and budget questions are answered from the stored counts; nothing is encoded again.

Defined results: null and empty texts have 0 bytes and 0 tokens; the vocabulary's
special strings inside a text count as one token each, as the tokenizer library's
default has it (a prefix that ends inside one counts it as ordinary text); very long texts are treated whole; repeated rows give equal rows.
"""

from __future__ import annotations

import json
from itertools import accumulate

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from .common import map_texts, table

#: Bytes of pre-tokens and of stored counts that a worker keeps at once, and the longest pre-token that is kept (a count fits a byte).
CACHE_BYTES, LONGEST_KEPT = 224 << 20, 250


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from graphpush import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> dict[str, int]:
    """The printable character that stands for each byte in byte-level vocabularies: itself, or one from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class PrefixCounter:
    """Exact token counts of texts and of all their prefixes."""

    def __init__(self, path: str | None = None, pattern: str | None = None):
        from graphpush import _tokenizer_assets
        import regex

        with open(path or vocabulary_path(), encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        special = [t["content"] for t in spec["added_tokens"]]
        self.tokens = {bytes(letters[c] for c in t) for t in spec["model"]["vocab"] if t not in special}
        merges = (m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"])
        self.merges = {tuple(bytes(letters[c] for c in side) for side in pair): i for i, pair in enumerate(merges)}
        self.pieces = regex.compile(pattern or _tokenizer_assets.PATTERN)
        self.blank = regex.compile(r"\s+")
        self.special = regex.compile("|".join(regex.escape(s) for s in sorted(special, key=len, reverse=True))) if special else None
        self.longest = max(map(len, self.tokens))
        self.pairs: dict[tuple[bytes, bytes], bool] = {}
        self.stored: dict[str, bytes] = {}
        self.kept = 0

    def _merged(self, data: bytes) -> list[bytes]:
        """Plain merging by rank; only for pairs of tokens, which are short."""
        parts = [data[i : i + 1] for i in range(len(data))]
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                r = self.merges.get((parts[i], parts[i + 1]))
                if r is not None and (best is None or r < best):
                    best, at = r, i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _stand(self, u: bytes, t: bytes) -> bool:
        """Whether ``u`` followed by ``t`` encodes to those two tokens."""
        key = (u, t)
        ok = self.pairs.get(key)
        if ok is None:
            if len(self.pairs) > 600_000:
                self.pairs.clear()
            ok = self.pairs[key] = self._merged(u + t) == [u, t]
        return ok

    def piece(self, data: bytes) -> list[int]:
        """Counts of the tokens of every prefix of one pre-token (index: bytes)."""
        tokens, pairs, stand, longest = self.tokens, self.pairs.get, self._stand, self.longest
        count, last = [0], [b""]
        for i in range(1, len(data) + 1):
            at = i - longest if i > longest else 0
            t = data[at:i]
            while True:
                if t in tokens:
                    u = last[at]
                    if not u:
                        break
                    ok = pairs((u, t))
                    if stand(u, t) if ok is None else ok:
                        break
                at += 1
                t = t[1:]
            count.append(count[at] + 1)
            last.append(t)
        return count

    def counts(self, piece: str) -> bytes | list[int]:
        """Stored counts of a pre-token at each of its character ends."""
        got = self.stored.get(piece)
        if got is None:
            got = self.piece(piece.encode())[1:]
            if not piece.isascii():
                got = [got[k - 1] for k in accumulate(len(c.encode()) for c in piece)]
            if len(piece) == 3 and piece[0] == "'" and piece[1].isalpha():
                got[1] = got[0] + self.counts(piece[1])[0]  # a cut contraction is two pre-tokens
            if len(piece) <= LONGEST_KEPT and got[-1] < 256:
                if self.kept > CACHE_BYTES:
                    self.stored.clear()
                    self.kept = 0
                self.kept += 200 + 3 * len(piece)  # the key, the counts, their place in the table
                got = self.stored[piece] = bytes(got)
        return got

    def _runs(self, text: str):
        """(start, run between special strings), and (start, None) for each of those."""
        at = 0
        for m in self.special.finditer(text) if self.special else ():
            yield at, text[at : m.start()]
            yield m.start(), None
            at = m.end()
        yield at, text[at:]

    def count(self, text: str | None) -> int:
        """Tokens of the whole text."""
        if not text:
            return 0
        if self.special is None or "<|" not in text:
            return self._count(text)
        return sum(1 if run is None else self._count(run) for _, run in self._runs(text))

    def _count(self, text: str) -> int:
        stored, total = self.stored.get, 0
        for p in self.pieces.findall(text):
            total += (stored(p) or self.counts(p))[-1]
        return total

    def prefixes(self, text: str | None) -> np.ndarray:
        """Tokens of ``text[:i]`` for every i from 0 to its length."""
        text = text or ""
        out, total, tail = np.zeros(len(text) + 1, np.int32), 0, 0
        for at, run in self._runs(text):
            if run is None:
                # A cut inside the special string leaves ordinary text, which the pre-token before it may run on into.
                end = self.special.match(text, at).end()
                out[at + 1 : end] = out[tail] + self.prefixes_of_run(text[tail : end - 1])[at - tail + 1 :]
                total += 1
                out[end] = total
                continue
            last = None
            for last in self.pieces.finditer(run):
                pass
            tail = at + last.start() if last else at
            out[at : at + len(run) + 1] = total + self.prefixes_of_run(run)
            total = int(out[at + len(run)])
        return out

    def prefixes_of_run(self, run: str) -> np.ndarray:
        """The same for a text without special strings."""
        out, total = [0], 0
        for p in self.pieces.findall(run):
            got = self.counts(p)
            out += [total + c for c in got]
            total += got[-1]
        whole = out[-1]
        # White space before a cut is one pre-token, whatever follows it in the uncut text.
        for m in self.blank.finditer(run):
            if m.end() - m.start() > 1 or m.end() < len(run):
                base = out[m.start()]
                out[m.start() + 1 : m.end() + 1] = [base + c for c in self.counts(m.group())]
        return np.array(out if not run or run[-1].isspace() else [*out[:-1], whole], np.int32)

    def fit(self, prefixes: np.ndarray, budget: int) -> int:
        """Most characters of a prefix that has at most ``budget`` tokens."""
        return int(np.flatnonzero(prefixes <= budget)[-1]) if budget >= 0 else 0


_COUNTERS: dict[tuple, PrefixCounter] = {}


def counter(path: str | None = None) -> PrefixCounter:
    """The worker's counter for a vocabulary file; its tables outlive a batch."""
    if path not in _COUNTERS:
        _COUNTERS[path] = PrefixCounter(path)
    return _COUNTERS[path]


def token_counts(docs: DataFrame, limit: int = 1024, path: str | None = None) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of every whole text."""

    def fn(ids, texts):
        count = counter(path).count
        n = [count(t) for t in texts]
        return {"doc_id": ids[0], "n_bytes": [len(t.encode()) if t else 0 for t in texts], "n_tokens": n, "over_limit": [x > limit for x in n]}

    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {kind}, n_bytes long, n_tokens long, over_limit boolean")


def prefix_table(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, counts): the tokens of every prefix of the text, by its characters from 0 on."""

    def fn(ids, texts):
        return {"doc_id": ids[0], "counts": [counter(path).prefixes(t) for t in texts]}

    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {kind}, counts array<int>")


def truncate(docs: DataFrame, budget: int, path: str | None = None) -> DataFrame:
    """(doc_id, text, n_tokens) with each text cut to its longest prefix within ``budget`` tokens."""

    def fn(ids, texts):
        c, cut, n = counter(path), [], []
        for t in texts:
            stored = c.prefixes(t)
            k = c.fit(stored, budget)
            cut.append(None if t is None else t[:k])
            n.append(int(stored[k]))
        return {"doc_id": ids[0], "text": cut, "n_tokens": n}

    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {kind}, text string, n_tokens long")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents", "doc_id", "text"))
