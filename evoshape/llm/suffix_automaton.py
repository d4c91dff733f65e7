"""Suffix automata of bounded reference shards, broadcast to streamed documents."""

from __future__ import annotations

from pyspark.sql import DataFrame

from evoshape.llm.textops import null_safe_texts, released

#: Words of one reference shard; an automaton has at most twice as many states.
SHARD_WORDS = 200_000


class SuffixAutomaton:
    """All factors of some sequences. Sequences are added one after the other; no factor runs over a border."""

    def __init__(self):
        self.next: list[dict] = [{}]
        self.link = [-1]
        self.length = [0]

    def _state(self, length: int, edges: dict, link: int) -> int:
        self.next.append(edges)
        self.length.append(length)
        self.link.append(link)
        return len(self.length) - 1

    def _split(self, p: int, q: int, w) -> int:
        """The state for the factors of q that are at most one longer than p's."""
        c = self._state(self.length[p] + 1, dict(self.next[q]), self.link[q])
        self.link[q] = c
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = c
            p = self.link[p]
        return c

    def add(self, words: list) -> None:
        last = 0
        for w in words:
            q = self.next[last].get(w)
            if q is not None:  # this factor is known already
                last = q if self.length[q] == self.length[last] + 1 else self._split(last, q, w)
                continue
            new, p = self._state(self.length[last] + 1, {}, 0), last
            while p >= 0 and w not in self.next[p]:
                self.next[p][w] = new
                p = self.link[p]
            if p >= 0:
                q = self.next[p][w]
                self.link[new] = q if self.length[q] == self.length[p] + 1 else self._split(p, q, w)
            last = new

    def matching(self, words: list) -> list[int]:
        """Matching statistics: for each position the length of the longest factor that ends there."""
        out, state, n = [], 0, 0
        nxt, link, length = self.next, self.link, self.length
        for w in words:
            while state and w not in nxt[state]:
                state = link[state]
                n = length[state]
            if w in nxt[state]:
                state, n = nxt[state][w], n + 1
            out.append(n)
        return out


class FirstOccurrences(SuffixAutomaton):
    """An automaton whose states know where their factors end first; sequences come in the order of their places."""

    def __init__(self):
        super().__init__()
        self.first = [0]

    def _split(self, p: int, q: int, w) -> int:
        self.first.append(self.first[q])
        return super()._split(p, q, w)

    def scan(self, words: list, doc: int, start: int, k: int) -> list[int]:
        """Adds a sequence that starts at a place of a document; the ends of its windows of k words that occur first at another place."""
        nxt, link, length, first = self.next, self.link, self.length, self.first
        out, last, place = [], 0, (doc << 40) + start
        for e, w in enumerate(words, 1):
            q = nxt[last].get(w)
            if q is not None:  # the sequence so far is known
                last = s = q if length[q] == e else self._split(last, q, w)
            else:
                new, p = len(length), last
                nxt.append({})
                length.append(e)
                link.append(0)
                first.append(place + e)
                while p >= 0 and w not in nxt[p]:
                    nxt[p][w] = new
                    p = link[p]
                if p >= 0:
                    q = nxt[p][w]
                    link[new] = q if length[q] == length[p] + 1 else self._split(p, q, w)
                last, s = new, link[new]
            if length[s] >= k:
                while length[link[s]] >= k:  # to the state of the window itself
                    s = link[s]
                if first[s] != place + e:
                    out.append(e)
        return out


def covered(statistics: list[int], at_least: int) -> list[tuple[int, int]]:
    """Maximal spans [start, end) of words that lie in a match of the length or longer."""
    out: list[list[int]] = []
    for end, n in enumerate(statistics, 1):
        if n >= at_least:
            if out and end - n <= out[-1][1]:
                out[-1][0] = min(out[-1][0], end - n)
                out[-1][1] = end
                while len(out) > 1 and out[-1][0] <= out[-2][1]:
                    low = min(out[-1][0], out[-2][0])
                    out.pop()
                    out[-1] = [low, end]
            else:
                out.append([end - n, end])
    return [(a, b) for a, b in out]


def _shards(texts, shard_words: int):
    """Lists of word sequences, each of bounded size; a long text is cut with an overlap that the caller asked for."""
    held, size = [], 0
    for words in texts:
        if size and size + len(words) > shard_words:
            yield held
            held, size = [], 0
        held.append(words)
        size += len(words)
    if held:
        yield held


def remove_reference_spans(docs: DataFrame, reference: DataFrame, at_least: int = 20, id_col: str = "doc_id", text_col: str = "text", ref_col: str = "text", shard_words: int = SHARD_WORDS, most_shards: int = 64) -> DataFrame:
    """doc_id, n_words, spans (array of start, end in words) and the text without them, joined by one space.

    Every word inside a run of ``at_least`` or more words that some reference text holds is removed. The reference is
    read to the driver shard by shard and each shard's automaton is broadcast; a reference of more than
    ``shard_words * most_shards`` words is refused, as it has to be of bounded size. Null texts, of documents and of
    the reference, have no words; an empty reference removes nothing; repeated rows repeat; an empty table gives no
    rows; other columns of ``docs`` stay behind, so none can clash.
    """
    spark = docs.sparkSession
    words = (bytes(r[0] or "", "utf-8").split() for r in reference.select(reference[ref_col].cast("string")).toLocalIterator())
    automata = []
    for shard in _shards(words, shard_words):
        if len(automata) == most_shards or sum(map(len, shard)) > 2 * shard_words:
            raise ValueError("the reference is too large to be broadcast")
        a = SuffixAutomaton()
        for seq in shard:
            a.add(seq)
        automata.append(spark.sparkContext.broadcast(a))

    import pyarrow as pa

    def run(batches):
        for b in batches:
            n, spans, kept = [], [], []
            for t in null_safe_texts(b.column(1)):
                seq = t.encode().split()
                best = [0] * len(seq)
                for a in automata:
                    best = list(map(max, best, a.value.matching(seq)))
                found = covered(best, at_least)
                n.append(len(seq))
                spans.append([{"start": x, "end": y} for x, y in found])
                drop = {k for x, y in found for k in range(x, y)}
                kept.append(b" ".join([w for k, w in enumerate(seq) if k not in drop]).decode())
            kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(spans, kind), pa.array(kept, pa.string())], ["doc_id", "n_words", "spans", "text"])

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(lambda b: released(run(b)), "doc_id long, n_words long, spans array<struct<start:long,end:long>>, text string")
