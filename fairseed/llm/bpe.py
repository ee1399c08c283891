"""BPE encoding and decoding as a streaming transducer with bounded lookahead.

A word goes in symbol by symbol. For each prefix the last token of its encoding is known from the tokens
that end there and from which pairs of tokens may stand side by side, so encodings of all prefixes form a
tree; a token is stable, and leaves, once all open branches agree on it. The merge list bounds how far they can
stay apart (``sufficient_lookahead``): tokens that end further back leave at the latest, so memory doesn't grow with
the text. Every word goes through the transducer; a cache of bounded size in front of it remembers short ones.
Ids and decoded text leave word by word into running hashes. Decoding feeds token by token through a state machine
that holds at most an unfinished UTF-8 sequence.
"""

from __future__ import annotations

import codecs
import functools
import hashlib
import itertools
import json
import unicodedata
from collections.abc import Iterable, Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairseed.llm.packing import byte_alphabet

#: Words of up to so many characters may be cached.
SHORT = 48
#: Words whose ids and decoded text are held before they go into the hashes.
HELD = 4096
#: Texts of fewer characters give their words at once.
SMALL = 1 << 15
#: Entries of the word cache; beyond it the older half goes.
CACHE = 500_000


class Transducer:
    """Encoder and decoder of a tokenizers file with a BPE model over byte-level letters."""

    def __init__(self, path: str):
        spec = json.load(open(path, encoding="utf-8"))
        model = spec["model"]
        if model["type"] != "BPE" or any(model.get(k) for k in ("unk_token", "continuing_subword_prefix", "dropout", "byte_fallback", "ignore_merges")):
            raise ValueError("only plain BPE models are supported")
        self.vocab: dict[str, int] = model["vocab"]
        self.token = {i: t for t, i in self.vocab.items()} | {t["id"]: t["content"] for t in spec["added_tokens"]}
        self.suffix = model.get("end_of_word_suffix") or ""
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.rank = {}
        #: the rule that makes a token, with its two parts
        self.made: dict[int, tuple[int, int, int]] = {}
        for r, (a, b) in enumerate(merges):
            i, j, t = self.vocab[a], self.vocab[b], self.vocab[a + b]
            self.rank[i, j] = (r, t)
            self.made.setdefault(t, (r, i, j))
        letters = {b: c for c, b in byte_alphabet().items()}
        self.letter = [letters[b] for b in range(256)]
        self.first = [self.vocab[c] for c in self.letter]
        self.last = [self.vocab[c + self.suffix] for c in self.letter]
        self.byte = {c: b for b, c in letters.items()}
        # Symbols of a token: byte letters, the last with the word end if the token has it.
        self.longest = max(len(t.removesuffix(self.suffix) if self.suffix else t) for t in self.vocab)
        self.rules = len(merges)
        self.lookahead = self.sufficient_lookahead()
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut = regex.compile("|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True))) if self.special else None
        self.steps = self._steps(spec["normalizer"])
        pattern = self._pattern(spec["pre_tokenizer"])
        self.words, self.all_words = pattern.finditer, pattern.findall
        self.decoder = (spec["decoder"] or {}).get("type")
        self.old: dict[str, tuple[str, str]] = {}
        self.new: dict[str, tuple[str, str]] = {}
        self.beside = functools.lru_cache(1 << 18)(self._beside)
        # Tokens letter by letter from their ends: those within a word, and those at the end of one.
        self.inner, self.final = self._backwards(False), self._backwards(bool(self.suffix))
        self.letters = {b: c for b, c in enumerate(self.letter)}

    # ---- from text to words ----
    @staticmethod
    def _steps(normalizer: dict | None) -> list[str]:
        parts = (normalizer or {"normalizers": []}).get("normalizers") or [normalizer]
        kinds = [p["type"] for p in parts if p]
        known = {"NFC", "Lowercase", "Replace"}
        if set(kinds) - known or any(p["type"] == "Replace" and (p["pattern"], p["content"]) != ({"Regex": "\\s+"}, " ") for p in parts if p):
            raise ValueError(f"unknown normalizer among {kinds}")
        return kinds

    @staticmethod
    def _pattern(pre: dict):
        for p in pre.get("pretokenizers", [pre]):
            if p["type"] == "Split" and p["behavior"] == "Removed" and p["invert"]:
                return regex.compile(p["pattern"]["Regex"])
        raise ValueError("unknown pre-tokenizer")

    def normalise(self, text: str) -> str:
        for s in self.steps:
            if s == "NFC" and not text.isascii():
                text = unicodedata.normalize("NFC", text)
            elif s == "Lowercase":  # letter by letter: no rule for a sigma at the end of a word
                text = text.replace("Σ", "σ").lower()
        return text

    # ---- from a word to ids ----
    def merge(self, ids: list[int]) -> list[int]:
        """Apply the merges to a short list of symbols, best rank first, leftmost first."""
        rank = self.rank
        while len(ids) > 1:
            best, at, to = self.rules, -1, 0
            for i in range(len(ids) - 1):
                r = rank.get((ids[i], ids[i + 1]))
                if r is not None and r[0] < best:
                    best, at, to = r[0], i, r[1]
            if at < 0:
                break
            ids[at : at + 2] = [to]
        return ids

    def symbols(self, token: int) -> list[int]:
        t = self.token[token]
        end = bool(self.suffix) and t.endswith(self.suffix)
        raw = [self.byte[c] for c in (t.removesuffix(self.suffix) if end else t)]
        ids = [self.first[b] for b in raw]
        return [*ids[:-1], self.last[raw[-1]]] if end else ids

    def _beside(self, a: int, b: int) -> bool:
        """Whether two tokens can stand side by side: no rule joins their touching ends while both tokens come about.

        The tokens are taken apart again, the later rule first. As long as two ends touch, until rule ``limit`` makes one of
        them part of more, a rule for both of them would have come first."""
        limit, none = self.rules, (-1, 0, 0)
        while True:
            cross = self.rank.get((a, b))
            if cross is not None and cross[0] < limit:
                return False
            (ra, _, tail), (rb, head, _) = self.made.get(a, none), self.made.get(b, none)
            if ra < 0 and rb < 0:
                return True
            # Of equal rules the left one comes first: it goes ahead of a rule across, a right one behind.
            if ra > rb:
                limit, a = ra, tail
            else:
                limit, b = rb + 1, head

    def whole(self, t: int) -> bool:
        """Whether a token is the encoding of its own symbols."""
        return self.merge(self.symbols(t)) == [t]

    def _backwards(self, end: bool) -> dict:
        """A tree of letters: a path from the root spells a token backwards, whose id is under the empty letter."""
        root: dict = {}
        for name, t in self.vocab.items():
            if name.endswith(self.suffix) != end and self.suffix or set(name.removesuffix(self.suffix)) - self.byte.keys() or not self.whole(t):
                continue
            node = root
            for c in reversed(name.removesuffix(self.suffix) if end else name):
                node = node.setdefault(c, {})
            node[""] = t
        return root

    def sufficient_lookahead(self) -> int:
        """Symbols after which a token can't change any more. A change travels left through one rule of the
        merge list at a time, each reaching back by a token at most and each rule used once."""
        return self.rules * self.longest

    def stream(self, data: Iterable[int]) -> Iterator[int]:
        """Ids of one word given as bytes, each as soon as it is stable. At most the lookahead and a few tokens are held."""
        text = ""  # letters not yet covered by emitted tokens
        chain: list[int | None] = [None]  # last token of the encoding of each prefix of the text
        reach: list[int] = [0]  # its length
        before: int | None = None  # the token emitted last
        beside, step = self.beside, 4 * self.longest
        source = iter(data)
        held = bytes(itertools.islice(source, step))
        while held:
            following = bytes(itertools.islice(source, step))
            begin, text = len(text), text + held.decode("latin-1").translate(self.letters)
            size = len(text)
            for i in range(begin + 1, size + 1):
                node, j, token = (self.final if not following and i == size else self.inner), i, None
                while j > 0:
                    j -= 1
                    node = node.get(text[j])
                    if node is None:
                        break
                    t = node.get("")
                    if t is None:
                        continue
                    left = chain[j] if j else before
                    if beside(left, t) if left is not None else not j:
                        token = t
                        break
                chain.append(token)
                reach.append(i - j)
            # What all encodings that are still open agree on is stable, and so is what lies behind the lookahead.
            open_ = {size} if not following else {p for p in range(max(0, size - self.longest + 1), size + 1) if chain[p] is not None or p == 0}
            while len(open_) > 1 and max(open_) > size - self.lookahead:
                p = max(open_)
                open_.remove(p)
                open_.add(p - reach[p] if p else 0)
            stop = p = max(open_)
            out = []
            while p > 0:
                out.append(chain[p])
                p -= reach[p]
            yield from reversed(out)
            if stop:
                before, text = chain[stop], text[stop:]
                chain, reach = [None, *chain[stop + 1 :]], [0, *reach[stop + 1 :]]
            held = following

    def word(self, word: str) -> list[int]:
        return list(self.stream(word.encode("utf-8", "replace")))

    def _known(self, word: str) -> tuple[str, str]:
        """(ids as text, decoded text) of a word."""
        got = self.old.get(word)
        if got is None:
            ids = self.word(word)
            got = (" ".join(map(str, ids)), self.decode(ids))
        if len(word) <= SHORT:
            if len(self.new) >= CACHE // 2:
                self.old, self.new = self.new, {}
            self.new[word] = got
        return got

    def segments(self, text: str) -> Iterator[tuple[bool, str]]:
        """(is special, piece): strings of special tokens are found in the raw text."""
        at = 0
        for m in self.cut.finditer(text) if self.cut else ():
            if m.start() > at:
                yield False, text[at : m.start()]
            yield True, m.group()
            at = m.end()
        if at < len(text):
            yield False, text[at:]

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        for special, piece in self.segments(text):
            if special:
                out.append(self.special[piece])
            else:
                for m in self.words(self.normalise(piece)):
                    out += self.word(m[0])
        return out

    def parts(self, text: str) -> Iterator[tuple[list[str], list[str]]]:
        """(ids as texts, decoded texts) of HELD words at a time. Only for tokenizers whose words decode on their own."""
        new, known = self.new.get, self._known
        for special, piece in self.segments(text):
            if special:
                yield [str(self.special[piece])], [piece]
                continue
            if len(piece) < SMALL:
                held = iter([self.all_words(self.normalise(piece))])
            else:
                found = self.words(self.normalise(piece))
                held = iter(lambda found=found: [m[0] for m in itertools.islice(found, HELD)], [])
            for own in held:
                pairs = [new(w) or known(w) for w in own]
                if pairs:
                    yield [p[0] for p in pairs], [p[1] for p in pairs]

    def digests(self, text: str) -> tuple[int, str, str]:
        """(number of ids, SHA-256 of the ids joined by spaces, SHA-256 of the decoded text)."""
        ids, back, n = hashlib.sha256(), hashlib.sha256(), 0
        if self.decoder is not None:
            own = self.encode(text)
            ids.update(" ".join(map(str, own)).encode())
            for piece in self.pieces(own):
                back.update(piece.encode())
            return len(own), ids.hexdigest(), back.hexdigest()
        for of_ids, of_text in self.parts(text):
            between = " " if n else ""
            joined = " ".join(of_ids)
            n += joined.count(" ") + 1
            ids.update((between + joined).encode())
            back.update((between + " ".join(of_text)).encode())
        return n, ids.hexdigest(), back.hexdigest()

    # ---- from ids to text ----
    def pieces(self, ids: Iterable[int]) -> Iterator[str]:
        """Decoded text in parts. Without a decoder tokens are joined by spaces; a byte-level decoder holds
        the bytes of an unfinished character back until the rest is there."""
        if self.decoder is None:
            for i, t in enumerate(ids):
                yield (" " if i else "") + self.token.get(t, "")
            return
        state = codecs.getincrementaldecoder("utf-8")("replace")
        for t in ids:
            name = self.token.get(t, "")
            if name in self.special:
                yield state.decode(b"", True) + name
                state.reset()
            else:
                yield state.decode(bytes(self.byte[c] for c in name))
        yield state.decode(b"", True)

    def decode(self, ids: Iterable[int]) -> str:
        return "".join(self.pieces(ids))


@functools.lru_cache(2)
def transducer(path: str) -> Transducer:
    return Transducer(path)


def encode_digests(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Return doc_id, n_tokens, ids_sha256, decoded_sha256 for every row of ``docs(doc_id, text)``.

    A null or empty text has no ids and decodes to the empty string. Rows are independent: repeated and null
    ids pass through, an empty table gives an empty result, other columns are ignored."""
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = transducer(tokenizer)
        for b in batches:
            n, ids, back = [], [], []
            for x in b.column(1):
                k, i, d = t.digests(x.as_py() or "")
                n.append(k)
                ids.append(i)
                back.append(d)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_ids(docs: DataFrame, tokenizer: str) -> DataFrame:
    """(doc_id, ids) of every row."""
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = transducer(tokenizer)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([t.encode(x.as_py() or "") for x in b.column(1)], pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, ids array<int>")


def decode_ids(rows: DataFrame, tokenizer: str) -> DataFrame:
    """(doc_id, text) of rows (doc_id, ids); null ids give an empty text."""
    kind = dict(rows.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = transducer(tokenizer)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([t.decode(x.as_py() or ()) for x in b.column(1)], pa.string())], names=["doc_id", "text"])

    return rows.select("doc_id", F.col("ids")).mapInArrow(run, f"doc_id {kind}, text string")
