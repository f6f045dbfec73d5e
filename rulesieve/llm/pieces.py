"""SentencePiece encoding and decoding over a relational lattice.

A text is written with word marks for blanks and falls into words (a run of marks and what follows) that no piece
crosses. For a table of words, substrings of bounded length are exploded and joined with the piece table; the
edges of a word are grouped, and a fold with Spark's ``aggregate`` keeps the path to each position. That encodes the
corpus' most frequent words, a dictionary of fixed size. Words beyond it are rare and many: joining them back would
shuffle every occurrence of them, so workers run the same recurrence on them in place, each distinct one once.

The scores of a merge-order (BPE) model are ranks of merges, and its encoding of a word is the one path on which the
merges would leave every two neighbouring pieces apart (``Merges.apart``). So a path's score counts the neighbours that
would have been merged, the fold keeps the best one, of score zero, to each position, and the ids are the library's.
A character that no piece covers falls back to the byte pieces of its UTF-8 form. Decoding gives the text back exactly.

Defined cases: null and empty texts have no pieces and decode to the empty text; the word mark itself is taken for
a blank, as the library does, so such texts decode with blanks (``round_trip`` tells); words beyond ``IN_PLACE``
characters are always encoded in place, whole; equal words have equal pieces; a model whose scores are not ranks of
merges is refused; rows with equal doc_id are each encoded; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import re
from array import array
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import chunked, cut, small_batches, worker_state

MARK = "▁"
#: Words of the dictionary that the relational lattice encodes, and the longest that it takes.
DICTIONARY, IN_PLACE = 100_000, 64
#: Words that a worker remembers.
REMEMBERED = 400_000
#: The id of a character without a piece, on a path.
BARE = -1

_RUN = re.compile(" +[^ ]*")


def read_model(path: str) -> list[tuple[int, str, float, str]]:
    """(id, piece, score, kind) of a SentencePiece model file; kind is normal, byte or other."""
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=path)
    kind = lambda i: "byte" if lib.is_byte(i) else "other" if lib.is_control(i) or lib.is_unknown(i) or lib.is_unused(i) else "normal"
    return [(i, lib.id_to_piece(i), lib.get_score(i), kind(i)) for i in range(lib.get_piece_size())]


class Merges:
    """In which order a model merges: every piece with the two that it is merged from, and the rank of that merge.

    Characters are merged with their neighbours by the best score, the leftmost of equal ones; a piece that its own
    characters do not lead to can't come out of any text and is left out.
    """

    def __init__(self, model: list[tuple[int, str, float, str]]) -> None:
        normal = [(i, p, s) for i, p, s, k in model if k == "normal"]
        if any(s != int(s) for _, p, s in normal if len(p) > 1):
            raise ValueError("the scores of this model are not ranks of merges")
        order = {i: n for n, (i, _, _) in enumerate(sorted(normal, key=lambda x: (-x[2], x[0])))}
        of = {p: (order[i], i) for i, p, _ in normal}
        size = max((i for i, _, _, _ in model), default=-1) + 1
        self.rank, self.left, self.right = [-1] * size, list(range(size)), list(range(size))
        self.made: dict[tuple[int, int], int] = {}
        self.known: dict[tuple[int, int], bool] = {}
        self.reached: set[int] = set()
        for i, p, _ in normal:
            parts, last = list(p), None
            while len(parts) > 1:
                ways = [(of[x][0], n) for n, x in enumerate(map("".join, zip(parts, parts[1:]))) if x in of]
                if not ways:
                    break
                n = min(ways)[1]
                last = parts[n], parts[n + 1]
                parts[n : n + 2] = ["".join(last)]
            if len(parts) > 1 or last and not all(x in of for x in last):
                continue
            self.reached.add(i)
            if last:
                self.left[i], self.right[i], self.rank[i] = of[last[0]][1], of[last[1]][1], order[i]
                self.made[self.left[i], self.right[i]] = order[i]

    def apart(self, a: int, b: int) -> bool:
        """Whether piece ``b`` after piece ``a`` stays apart from it: merges are undone, the later one first, and none that
        joins the two sides may come before the one that was undone."""
        if a == BARE or b == BARE:
            return True
        got = self.known.get((a, b))
        if got is None:
            got = self.known[a, b] = self._apart(a, b)
        return got

    def _apart(self, a: int, b: int) -> bool:
        rank, before = self.rank, float("inf")
        while True:
            if self.made.get((a, b), before) < before:
                return False
            if rank[a] < 0 and rank[b] < 0:
                return True
            if rank[a] > rank[b]:
                before, a = rank[a], self.right[a]
            else:
                before, b = rank[b] + 1, self.left[b]


def piece_table(spark: SparkSession, model: list[tuple[int, str, float, str]]) -> DataFrame:
    """The model as a table; by Arrow, so that no Python worker is started for it."""
    kinds = (pa.int32(), pa.string(), pa.float64(), pa.string())
    return spark.createDataFrame(pa.table([pa.array(c, k) for c, k in zip(zip(*model), kinds)], names=["id", "piece", "score", "kind"]))


def spaced_words(text: str) -> list[str]:
    """Words of a text with blanks for marks: most texts then stay one byte a character, which is faster to cut and look up."""
    if not text:
        return []
    if MARK in text:
        text = text.replace(MARK, " ")
    return _RUN.findall(" " + text)


def words_of(text: str) -> list[str]:
    """Words of a text, each with its marks."""
    return [w.replace(" ", MARK) for w in spaced_words(text)]


def encode_words(words: DataFrame, model: list[tuple[int, str, float, str]], merges: Merges) -> DataFrame:
    """word and ids (array of int) of every distinct word of ``words`` (one column ``word``).

    Positions count code points; ``ids`` holds for a byte fallback the ids of its bytes.
    """
    spark = words.sparkSession
    normal = piece_table(spark, [x for x in model if x[0] in merges.reached]).select("piece", "id")
    longest = max((len(p) for i, p, _, _ in model if i in merges.reached), default=1)
    byte_ids = [i for i, _, _, k in model if k == "byte"]
    # A word is a small row that becomes many edges, so words are not coalesced.
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)
    own = words.select("word").filter("length(word) > 0").repartition(parts, "word").distinct()
    spans = own.select("word", F.length("word").alias("n"), F.explode(F.sequence(F.lit(1), F.length("word"))).alias("at"))
    spans = spans.select("word", "n", "at", F.explode(F.sequence(F.lit(1), F.least(F.lit(longest), F.col("n") - F.col("at") + 1))).alias("len"))
    # Vocabularies are bounded, so their table is broadcast; single characters stay without a piece for the fallback.
    edges = spans.withColumn("piece", F.expr("substring(word, at, len)")).join(F.broadcast(normal), "piece", "left").filter("id is not null or len = 1")
    octets = F.transform(F.sequence(F.lit(1), F.octet_length("piece")), lambda i: F.element_at(F.lit(byte_ids), F.conv(F.hex(F.substring(F.encode("piece", "utf-8"), i, F.lit(1))), 16, 10).cast("int") + 1)) if byte_ids else F.array(F.lit(-1))
    edge = F.struct((F.col("at") + F.col("len") - 1).alias("end"), F.col("at").alias("at"), F.coalesce("id", F.lit(BARE)).alias("id"), F.when(F.col("id").isNotNull(), F.array("id")).otherwise(octets).alias("ids"))
    lattice = edges.groupBy("word").agg(F.sort_array(F.collect_list(edge)).alias("edges"))
    shared = spark.sparkContext.broadcast(merges)

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """To each edge the pieces before it from which it stays apart."""
        apart = shared.value.apart
        for batch in batches:
            edges = batch.column(1)
            first = np.asarray(edges.offsets) - np.asarray(edges.offsets)[0]
            end, at, piece = (edges.flatten().field(c).to_numpy(zero_copy_only=False).tolist() for c in ("end", "at", "id"))
            sizes, flat = [0], []
            for a, b in zip(first.tolist(), first[1:].tolist()):
                ends: dict[int, list[int]] = {}
                for k in range(a, b):
                    ends.setdefault(end[k], []).append(piece[k])
                for k in range(a, b):
                    flat += [p for p in ends.get(at[k] - 1, ()) if apart(p, piece[k])]
                    sizes.append(len(flat))
            before = pa.ListArray.from_arrays(pa.array(sizes, pa.int32()), pa.array(flat, pa.int32()))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(pa.array(first, pa.int32()), before)], names=["word", "edges", "before"])

    marked = lattice.mapInArrow(mark, "word string, edges array<struct<end: int, at: int, id: int, ids: array<int>>>, before array<array<int>>")
    # best[p] is the path to position p: its last piece and its ids. Edges come by end, and one edge to each end goes on
    # from a path without a score.
    path = f"struct({BARE} as last, cast(array() as array<int>) as ids)"
    fold = F.expr(f"""
        aggregate(arrays_zip(edges, before), array({path}), (best, x) ->
          CASE WHEN size(best) = x.edges.end AND (x.edges.at = 1 OR array_contains(x.before, best[x.edges.at - 1].last))
               THEN array_append(best, struct(x.edges.id as last, concat(best[x.edges.at - 1].ids, x.edges.ids) as ids))
               ELSE best END,
          best -> best[size(best) - 1].ids)""")
    return marked.select("word", fold.alias("ids"))


def _lookups(top: dict, pieces: Iterable[tuple[str, int]]):
    """The ``get`` of a trie's top, whose characters give the ``get`` of the next node."""
    nodes = {"": top}
    for p, i in pieces:
        for k in range(1, len(p) + 1):
            if p[:k] not in nodes:
                nodes[p[:k]] = own = {}
                nodes[p[: k - 1]][p[k - 1]] = own.get
        nodes[p][None] = i
    return top.get


class Encoder(dict):
    """Ids of each word (with blanks for marks) as 32-bit numbers: the dictionary to begin with, others as they come."""

    def __init__(self, model: list[tuple[int, str, float, str]], dictionary: tuple[list[str], list[int], bytes] = ([], [], b""), merges: Merges | None = None) -> None:
        """``dictionary``: words, where the ids of each end, and the ids of all as 32-bit numbers."""
        super().__init__()
        self.merges = merges or Merges(model)
        normal = [(p, i) for i, p, _, k in model if k == "normal" and i in self.merges.reached]
        # A trie of the reversed pieces, as lookups: characters lead back, and None gives the id of a piece that starts there.
        self.trie = _lookups({}, ((p[::-1], i) for p, i in normal))
        self.of_byte = [i for i, _, _, k in model if k == "byte"]
        self.text_of = {i: p for i, p, _, k in model if k == "normal"}
        self.byte_of = {i: b for b, i in enumerate(self.of_byte)}
        words, ends, packed = dictionary
        self.known = {w.replace(MARK, " "): packed[4 * a : 4 * b] for w, a, b in zip(words, [0, *ends], ends)}
        # The dictionary's words are decoded once; ``learn`` sees to the others.
        self.lossy = {w for w, ids in self.known.items() if self.join(np.frombuffer(ids, np.int32).tolist()) != w.replace(" ", MARK)}
        self.update(self.known)

    def learn(self, words: Iterable[str]) -> None:
        """The recurrence of ``encode_words`` on many words. They go in order, so that a word takes over what the last
        one found for the prefix that they share."""
        if len(self) > REMEMBERED + len(self.known):
            self.clear()
            self.update(self.known)
        trie, apart, known = self.trie, self.merges.apart, self.merges.known.get
        start, piece = [0], [BARE]
        last = ""
        for key in sorted(words):
            word = key.replace(" ", MARK)
            n = len(word)
            k, most = 0, min(n, len(last))
            while k < most and word[k] == last[k]:
                k += 1
            del start[k + 1 :], piece[k + 1 :]
            last = word
            for end in range(k + 1, n + 1):
                where = at = end - 1
                which = BARE
                node = trie(word[at])
                while node is not None:
                    i = node(None)
                    if i is not None:
                        if not at:
                            where, which = 0, i
                            break
                        ok = known((piece[at], i))
                        if ok or ok is None and apart(piece[at], i):
                            where, which = at, i
                            break
                    if not at:
                        break
                    at -= 1
                    node = node(word[at])
                start.append(where)
                piece.append(which)
            out: list[int] = []
            end = n
            while end:
                if piece[end] >= 0:
                    out.append(piece[end])
                elif self.of_byte:
                    out.extend(self.of_byte[b] for b in reversed(word[start[end] : end].encode("utf-8", "surrogatepass")))
                else:
                    out.append(-1)
                end = start[end]
            out.reverse()
            # Pieces spell the word by construction; only a fallback to bytes may lose something.
            if -1 in piece[1:] and self.join(out) != word:
                self.lossy.add(key)
            self[key] = array("i", out).tobytes()

    def viterbi(self, word: str) -> list[int]:
        key = word.replace(MARK, " ")
        self.learn([key])
        return array("i", self.pop(key)).tolist()

    def __missing__(self, word: str) -> bytes:
        self.learn([word])
        return self[word] if len(word) <= IN_PLACE else self.pop(word)

    def encode(self, text: str | None) -> bytes:
        return b"".join(map(self.__getitem__, spaced_words(text or "")))

    def join(self, ids: list[int]) -> str:
        """Pieces joined, and runs of byte pieces read as UTF-8."""
        parts = list(map(self.text_of.get, ids))
        if None not in parts:
            return "".join(parts)
        out = [p.encode("utf-8", "surrogatepass") if p is not None else bytes((self.byte_of[i],)) if i in self.byte_of else b"" for i, p in zip(ids, parts)]
        return b"".join(out).decode("utf-8", "replace")

    def decode(self, ids: list[int]) -> str:
        """The text: pieces joined, marks turned to blanks, the first one dropped."""
        return self.join(ids).replace(MARK, " ").removeprefix(" ")

    def comes_back(self, text: str, words: list[str]) -> bool:
        """Whether the text decodes to itself. Byte pieces never run on into the next word, which starts with a mark, so
        a text comes back if its words do; each distinct word is decoded once, when it is encoded."""
        return MARK not in text and (not self.lossy or self.lossy.isdisjoint(words))


def encoder_of(shared) -> Encoder:
    """The worker's encoder for a broadcast (key, model, dictionary)."""
    key, model, dictionary, merges = shared.value
    return worker_state(("pieces", key), lambda: Encoder(model, dictionary, merges))


def frequent_words(docs: DataFrame, most: int = DICTIONARY) -> DataFrame:
    """The most frequent words of up to ``IN_PLACE`` characters, at most ``most`` of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def rows():
            words = [w for w in seen if len(w) <= IN_PLACE]
            return pa.RecordBatch.from_arrays([pa.array([w.replace(" ", MARK) for w in words], pa.string()), pa.array([seen[w] for w in words], pa.int64())], names=["word", "n"])

        for batch in chunked(batches, "text"):
            for t in batch.column(0):
                seen.update(spaced_words(t.as_py()))
                if len(seen) > 500_000:
                    yield rows()
                    seen.clear()
        if seen:
            yield rows()

    counts = docs.select("text").filter("text is not null").mapInArrow(run, "word string, n long")
    return at_most(cut(counts.groupBy("word").agg(F.sum("n").alias("n"))), most)


def at_most(counts: DataFrame, most: int) -> DataFrame:
    """The most frequent of (word, n), ``most`` at the most: those above a count that a histogram of counts gives.

    Counts fall into classes of about five per cent, so nothing is sorted and no task sees all words.
    """
    kind = F.floor(F.log2("n") * 16)
    room, least = most, None
    for r in counts.groupBy(kind.alias("c")).agg(F.count("*").alias("k")).orderBy(F.col("c").desc()).collect():
        if r.k > room:
            break
        room, least = room - r.k, r.c
    return counts.filter(kind >= least) if least is not None else counts.filter("false")


def encode_documents(docs: DataFrame, model_path: str, dictionary: int = DICTIONARY) -> DataFrame:
    """doc_id, n_words, n_pieces, ids and round_trip (whether decoding the ids gives the text) of every document."""
    import uuid

    spark = docs.sparkSession
    small_batches(spark)
    model = read_model(model_path)
    merges = Merges(model)
    words = frequent_words(docs, dictionary).select("word") if dictionary else None
    known = ([], [], b"")
    if dictionary:
        rows = encode_words(words, model, merges).toArrow()
        ids = [np.array(x, np.int32) for x in rows.column("ids").to_pylist()]
        known = (rows.column("word").to_pylist(), np.cumsum([len(x) for x in ids]).tolist(), b"".join(x.tobytes() for x in ids))
    shared = spark.sparkContext.broadcast((uuid.uuid4().hex, model, known, merges))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(shared)
        for batch in chunked(batches, "text", 1_000_000):
            words, sizes, same, flat = [], [], [], []
            texts = [t or "" for t in batch.column(1).to_pylist()]
            split = list(map(spaced_words, texts))
            found = [list(map(encoder.get, parts)) for parts in split]
            encoder.learn({w for parts, got in zip(split, found) if None in got for w, x in zip(parts, got) if x is None})
            for text, parts, got in zip(texts, split, found):
                ids = b"".join(got if None not in got else [encoder[w] if x is None else x for w, x in zip(parts, got)])
                words.append(len(parts))
                sizes.append(len(ids) // 4)
                same.append(encoder.comes_back(text, parts))
                flat.append(ids)
            for long in {w for parts in split for w in parts if len(w) > IN_PLACE}:
                encoder.pop(long, None)
            offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(flat), np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(words, pa.int64()), pa.array(sizes, pa.int64()), lists, pa.array(same, pa.bool_())], names=["doc_id", "n_words", "n_pieces", "ids", "round_trip"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_words long, n_pieces long, ids array<int>, round_trip boolean")


def decode_documents(encoded: DataFrame, model_path: str) -> DataFrame:
    """doc_id and text of documents given as ``ids``."""
    import uuid

    model = read_model(model_path)
    shared = encoded.sparkSession.sparkContext.broadcast((uuid.uuid4().hex, model, ([], [], b""), Merges(model)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(shared)
        for batch in batches:
            texts = [encoder.decode(ids or []) for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(run, "doc_id long, text string")
