"""Byte-pair encoding by prefix sharing over a trie of distinct words.

Method.  Greedy pair merging has the property that the encoding of a prefix is the encoding of a
shorter prefix plus one token: a boundary that no merge ever crosses separates two independent runs.
So one number per trie node suffices, the last token of the prefix that the node spells.  The distinct
new words of a batch go into a trie, a depth-first walk sets the last token of each node from its
ancestors (two tokens may stand side by side when no merge crosses their boundary), and a word's ids
are read back along those last tokens.  Shared prefixes are computed once; finished words are kept in a
bounded memo in each worker.

Vocabulary files are never trained here and never copied: their path is a parameter.
"""

from __future__ import annotations

import functools
import hashlib
import json
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from evoshape.llm.textops import null_safe_texts, released

#: Words that a worker remembers; beyond that only those of the current batch stay. Bounds memory, never changes results.
MEMO_WORDS = 500_000

_LATIN_ONLY = re.compile("[^\x00-ſ]")
_LETTER = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-ſ"
_NUMBER = "0-9\xb2\xb3\xb9\xbc-\xbe"
_SPACE = "\t-\r \x85\xa0"
# The pre-tokenization patterns of the two public vocabularies, for code points below U+0180.
_WORD_END_PIECES = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTER}]+|[{_NUMBER}]|[^{_SPACE}{_LETTER}{_NUMBER}]+")
_BYTE_LEVEL_PIECES = re.compile(
    f"'s|'t|'re|'ve|'m|'ll|'d| ?[{_LETTER}]+| ?[{_NUMBER}]+| ?[^{_SPACE}{_LETTER}{_NUMBER}]+|[{_SPACE}]+(?![^{_SPACE}])|[{_SPACE}]+"
)


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself if printable, else the next free code point from 256."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


# Fixed value: the split pattern of the public vocabulary with ends of words, as its file has it.
_WORD_END_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def family(spec: dict) -> str:
    """``word``: lowered, split into words with an end mark, no decoder. ``byte``: bytes of the text as it is, with its decoder. Other files are refused."""
    model, shown, cut, back = spec["model"], spec.get("normalizer"), spec.get("pre_tokenizer") or {}, spec.get("decoder")
    if model["type"] != "BPE" or any(model.get(k) for k in ("byte_fallback", "ignore_merges", "continuing_subword_prefix", "unk_token", "dropout")):
        raise ValueError("unsupported model")
    if model.get("end_of_word_suffix"):
        steps = [x["type"] for x in (shown or {}).get("normalizers", [])]
        parts = cut.get("pretokenizers", [])
        split = len(parts) == 2 and parts[0].get("pattern") == {"Regex": _WORD_END_SPLIT} and parts[0].get("invert") and parts[0].get("behavior") == "Removed" and parts[1]["type"] == "ByteLevel"
        if steps == ["NFC", "Replace", "Lowercase"] and split and not parts[1]["add_prefix_space"] and not parts[1]["use_regex"] and back is None:
            return "word"
    elif shown is None and cut.get("type") == "ByteLevel" and not cut["add_prefix_space"] and cut["use_regex"] and (back or {}).get("type") == "ByteLevel":
        return "byte"
    raise ValueError("unsupported normalizer, pre-tokenizer or decoder")


class TrieEncoder:
    """Encodes pieces of text with a merge vocabulary read from a ``tokenizers`` JSON file of a known family."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.family = family(spec)
        self.suffix = model.get("end_of_word_suffix") or ""
        self.vocab: dict[str, int] = model["vocab"]
        self.token_of = {i: t for t, i in self.vocab.items()}
        pairs = [tuple(m if isinstance(m, list) else m.split(" ")) for m in model["merges"]]
        self.rank = {(self.vocab[a], self.vocab[b]): r for r, (a, b) in enumerate(pairs)}
        self.parts = {}
        for a, b in reversed(pairs):
            self.parts[self.vocab[a + b]] = (self.vocab[a], self.vocab[b])
        self.longest = max(len(t.removesuffix(self.suffix) if self.suffix else t) for t in self.vocab)
        self.alphabet = byte_alphabet()
        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.special = {}
        for t in spec.get("added_tokens", []):
            if t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"]:
                raise ValueError(f"unsupported added token {t['content']}")
            self.special[t["content"]] = t["id"]
            self.token_of[t["id"]] = t["content"]
        longest_first = sorted(self.special, key=len, reverse=True)
        self.special_at = re.compile("(" + "|".join(map(re.escape, longest_first)) + ")") if self.special else None
        self._beside: dict[tuple[int, int], bool] = {}
        self._whole: dict[int, bool] = {}
        # whole tokens by their text, apart for the inside and for the end of a word
        sound = {t: i for t, i in self.vocab.items() if self.whole(i)}
        if self.suffix:
            self.inner_ids = {t: i for t, i in sound.items() if not t.endswith(self.suffix)}
            self.end_ids = {t.removesuffix(self.suffix): i for t, i in sound.items() if t.endswith(self.suffix)}
        else:
            self.inner_ids, self.end_ids = sound, None

    # -- which tokens may follow each other --------------------------------------------------------

    def _edge(self, token: int, right: bool) -> list[tuple[int, float]]:
        """The pieces that ever form one edge of a token, each with the rank of the merge that uses it up."""
        out, until = [], float("inf")
        while True:
            out.append((token, until))
            if token not in self.parts:
                return out
            a, b = self.parts[token]
            until, token = self.rank[(a, b)], b if right else a

    def beside(self, left: int, right: int) -> bool:
        """True if no merge crosses the boundary between the two tokens. Equal ranks go to the left first."""
        key = left << 20 | right
        known = self._beside.get(key)
        if known is None:
            known = True
            for x, x_until in self._edge(left, True):
                for y, y_until in self._edge(right, False):
                    r = self.rank.get((x, y))
                    if r is not None and r < x_until and r <= y_until:
                        known = False
            if len(self._beside) > 2_000_000:
                self._beside.clear()
            self._beside[key] = known
        return known

    def whole(self, token: int) -> bool:
        """True if the token's own text encodes to that one token."""
        known = self._whole.get(token)
        if known is None:
            if token not in self.parts:
                known = len(self.token_of[token].removesuffix(self.suffix) if self.suffix else self.token_of[token]) == 1
            else:
                a, b = self.parts[token]
                # the two halves must come about on their own, and the first merge over their boundary must be theirs
                ab = self.rank[(a, b)]
                known = self.whole(a) and self.whole(b)
                for x, x_until in self._edge(a, True):
                    for y, y_until in self._edge(b, False):
                        r = self.rank.get((x, y))
                        if (x, y) != (a, b) and r is not None and r < x_until and r <= y_until and r < ab:
                            known = False
            self._whole[token] = known
        return known

    # -- the trie ----------------------------------------------------------------------------------

    def encode_words(self, words) -> dict[str, list[int]]:
        """Ids of each distinct word (in stand-in letters), by one depth-first walk of their trie."""
        root: dict = {}
        for w in words:
            node = root
            for ch in w:
                node = node.setdefault(ch, {})
            node[""] = True
        inner_ids, end_ids, longest = self.inner_ids, self.end_ids, self.longest
        fits, beside = self._beside, self.beside
        out: dict[str, list[int]] = {}
        last: list[int] = [-1]
        back: list[int] = [0]
        stack = [(root, "")]
        while stack:
            node, prefix = stack.pop()
            d = len(prefix)
            ends = "" in node
            if d:
                del last[d:], back[d:]
                low = d - longest if d > longest else 0
                if end_ids is None or not ends or len(node) > 1:
                    for at in range(low, d):
                        t = inner_ids.get(prefix[at:])
                        if t is not None:
                            if at == 0:
                                break
                            u = last[at]
                            if u >= 0 and (ok if (ok := fits.get(u << 20 | t)) is not None else beside(u, t)):
                                break
                    else:
                        t, at = -1, 0
                    last.append(t)
                    back.append(at)
                if ends:
                    if end_ids is not None:
                        for at in range(low, d):
                            t = end_ids.get(prefix[at:])
                            if t is not None:
                                if at == 0:
                                    break
                                u = last[at]
                                if u >= 0 and (ok if (ok := fits.get(u << 20 | t)) is not None else beside(u, t)):
                                    break
                        else:
                            t, at = -1, 0
                    ids = []
                    while t >= 0:
                        ids.append(t)
                        if at == 0:
                            break
                        t, at = last[at], back[at]
                    else:
                        raise ValueError(f"no encoding for {prefix!r}")
                    ids.reverse()
                    out[prefix] = ids
                    if len(node) == 1:
                        continue
            for ch, child in node.items():
                if ch:
                    stack.append((child, prefix + ch))
        return out

    # -- texts -------------------------------------------------------------------------------------

    def stand_in(self, piece: str) -> str:
        if piece.isalpha() and piece.isascii():
            return piece
        a = self.alphabet
        return "".join([a[b] for b in piece.encode("utf-8")])

    def pieces(self, text: str) -> tuple[list[str], bool]:
        """Pieces of a text without special tokens; True if they are in stand-in letters already."""
        if _LATIN_ONLY.search(text) is None:
            if self.suffix:
                return _WORD_END_PIECES.findall(text.lower()), False
            return _BYTE_LEVEL_PIECES.findall(text), False
        lib = self.library
        shown = lib.normalizer.normalize_str(text) if lib.normalizer else text
        return [p for p, _ in lib.pre_tokenizer.pre_tokenize_str(shown)], True


class Memo(dict):
    """piece -> form of its ids, filled from the trie batch by batch."""

    def __init__(self, encoder: TrieEncoder, form):
        super().__init__()
        self.encoder, self.form = encoder, form
        self.raw: dict[str, object] = {}
        for content, i in encoder.special.items():
            self.keep_special(content, i)

    def keep_special(self, content: str, i: int) -> None:
        self[("special", content)] = self.form([i])

    def learn(self, cut: list[tuple[list, bool]]) -> None:
        """Encodes the pieces of a batch that are new."""
        seen: set = set()
        ready: set = set()
        for ps, done in cut:
            (ready if done else seen).update(ps)
        plain, fresh = seen - self.keys(), ready - self.raw.keys()
        if len(self) + len(self.raw) + len(plain) + len(fresh) > MEMO_WORDS:
            # what this batch uses stays: the words that come again and again
            kept, kept_raw = {p: self[p] for p in seen - plain}, {p: self.raw[p] for p in ready - fresh}
            self.clear()
            self.raw.clear()
            self.update(kept)
            self.raw.update(kept_raw)
            for content, i in self.encoder.special.items():
                self.keep_special(content, i)
        plain -= self.keys()
        shown = {p: self.encoder.stand_in(p) for p in plain if isinstance(p, str)}
        ids = self.encoder.encode_words({*shown.values(), *fresh})
        form = self.form
        for p, s in shown.items():
            self[p] = form(ids[s])
        for s in fresh:
            self.raw[s] = form(ids[s])

    def forms(self, texts: list[str]) -> list[list]:
        """Per text, the forms of its pieces in order."""
        enc = self.encoder
        cut: list[list[tuple[list, bool]]] = []
        for t in texts:
            if enc.special_at is not None and enc.special_at.search(t):
                parts = []
                for k, seg in enumerate(enc.special_at.split(t)):
                    parts.append(([("special", seg)], False) if k % 2 else enc.pieces(seg))
                cut.append(parts)
            else:
                cut.append([enc.pieces(t)])
        self.learn([p for parts in cut for p in parts])
        out = []
        for parts in cut:
            got: list = []
            for ps, done in parts:
                got.extend(map(self.raw.__getitem__ if done else self.__getitem__, ps))
            out.append(got)
        return out


@functools.lru_cache(maxsize=4)
def encoder(path: str) -> TrieEncoder:
    """One encoder per worker and vocabulary."""
    return TrieEncoder(path)


@functools.lru_cache(maxsize=4)
def id_memo(path: str) -> Memo:
    """Memo of little-endian 32-bit ids."""
    return Memo(encoder(path), lambda ids: np.asarray(ids, "<u4").tobytes())


@functools.lru_cache(maxsize=2)
def _rank_encoding(path: str):
    """The byte-level vocabulary for tiktoken: there a token's id is its rank."""
    import tiktoken
    from tokenizers import Tokenizer

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    if family(spec) != "byte":
        raise ValueError(f"not a byte-level vocabulary: {path}")
    back = {c: i for i, c in enumerate(byte_alphabet())}
    special = {t["content"]: t["id"] for t in spec["added_tokens"]}
    ranks = {bytes(back[c] for c in t): i for t, i in spec["model"]["vocab"].items() if t not in special}
    # Fixed value: the published split pattern of this vocabulary.
    pattern = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
    library = Tokenizer.from_file(path)
    library.no_truncation()
    library.no_padding()
    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens=special), library


def ordinary_ids(path: str, texts: list[str]):
    """Ids of whole texts as the tokenizers library gives them, as little-endian 32-bit bytes, for a byte-level vocabulary.

    Texts below U+0180 go through tiktoken, which has the same merges and is several times faster; any other text
    goes through the library itself.
    """
    fast, library = _rank_encoding(path)
    for t in texts:
        if _LATIN_ONLY.search(t) is None:
            yield fast.encode_to_numpy(t, allowed_special="all").astype("<u4").tobytes()
        else:
            yield np.asarray(library.encode(t, add_special_tokens=False).ids, "<u4").tobytes()


@functools.lru_cache(maxsize=2)
def _digest_memo(path: str) -> Memo:
    e = encoder(path)
    if e.family != "word":
        raise ValueError(f"tokens of {path} are not joined by spaces when decoded")
    return Memo(e, lambda ids: (" ".join(map(str, ids)), " ".join([e.token_of[i] for i in ids])))


def text_blocks(batch: pa.RecordBatch, column: str, most: int = 4_000_000):
    """Row ranges of a batch with their texts, some MB at a time: bounds the trie and the pieces held."""
    texts = null_safe_texts(batch.column(batch.schema.get_field_index(column)))
    start = size = 0
    for k, t in enumerate(texts):
        size += len(t)
        if size >= most:
            yield start, texts[start : k + 1]
            start, size = k + 1, 0
    if start < len(texts):
        yield start, texts[start:]


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """General encoder: one row per document with its token ids (array<int>); a null text gives an empty array.

    Repeated rows give repeated results; other columns of ``docs`` are left behind, so none can clash.
    """
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        for b in batches:
            for at, texts in text_blocks(b, "text"):
                ids = [np.frombuffer(b"".join(f), "<u4") for f in id_memo(path).forms(texts)]
                off = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype("int32")
                flat = np.concatenate(ids).astype("int32") if ids else np.zeros(0, "int32")
                yield pa.RecordBatch.from_arrays([b.column(0).slice(at, len(texts)), pa.ListArray.from_arrays(pa.array(off), pa.array(flat))], ["id", "ids"])

    return docs.select(docs[id_col].alias("id"), docs[text_col].cast("string").alias("text")).mapInArrow(lambda b: released(run(b)), f"id {kind}, ids array<int>").withColumnRenamed("id", id_col)


def decode_ids(rows: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """General decoder, as the library's decode with special tokens kept. Null ids give null text; an id outside the vocabulary is skipped."""
    kind = rows.schema[id_col].dataType.simpleString()

    def run(batches):
        e = encoder(path)
        back = {c: i for i, c in enumerate(e.alphabet)}
        for b in batches:
            texts = []
            for ids in b.column(1).to_pylist():
                if ids is None:
                    texts.append(None)
                elif e.library.decoder is None:
                    texts.append(" ".join(e.token_of[i] for i in ids if i in e.token_of))
                else:
                    raw = b"".join(e.token_of[i].encode() if e.token_of[i] in e.special else bytes(back[c] for c in e.token_of[i]) for i in ids if i in e.token_of)
                    texts.append(raw.decode("utf-8", "replace"))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string())], ["id", "text"])

    return rows.select(rows[id_col].alias("id"), rows[ids_col].alias("ids")).mapInArrow(lambda b: released(run(b)), f"id {kind}, text string").withColumnRenamed("id", id_col)


def token_digests(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: n_tokens, and SHA-256 of the decimal ids and of the decoded text. One pass, no shuffle.

    For vocabularies of the ``word`` family, whose decoded text is the tokens joined by spaces; others are refused.
    Null text counts as empty (0 tokens, digests of the empty string). Duplicate ids give one row per input row; an
    empty table gives no rows; other columns stay behind, so none can clash.
    """

    def run(batches):
        memo = _digest_memo(path)
        sha = hashlib.sha256
        for b in batches:
            for at, texts in text_blocks(b, "text"):
                n, a, d = [], [], []
                for forms in memo.forms(texts):
                    if forms:
                        ids, toks = zip(*forms)
                        ids = " ".join(ids)
                        n.append(ids.count(" ") + 1)
                        a.append(sha(ids.encode()).hexdigest())
                        d.append(sha(" ".join(toks).encode()).hexdigest())
                    else:
                        n.append(0)
                        a.append(sha(b"").hexdigest())
                        d.append(a[-1])
                yield pa.RecordBatch.from_arrays([b.column(0).slice(at, len(texts)), pa.array(n, pa.int64()), pa.array(a), pa.array(d)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(lambda b: released(run(b)), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
