"""Language-model scores from Elias-Fano n-gram tries that hold quantised smoothed probabilities.

The model is an interpolated trigram model with Dirichlet priors from the order below, kept in back-off form. With counts
c over the training tokens (N of them, V distinct), BEGIN twice before each text and one end token after it:

    p1(w)     = (c(w) + 1) / (N + V + 1)                              one place is left for all unknown words
    p2(w|v)   = a2(w|v) + g2(v) p1(w),      a2 = c(vw) / (c(v) + m2),     g2 = m2 / (c(v) + m2)
    p3(w|uv)  = a3(w|uv) + g3(uv) p2(w|v),  a3 = c(uvw) / (c(uv) + m3),   g3 = m3 / (c(uv) + m3)

so every distribution adds up to 1. What a trie stores are a2, a3 (discounted probabilities of the n-grams that occur) and
g2, g3 (back-off weights of the contexts), each as a 16-bit code on a logarithmic scale: 1/4000 of a decade, an
error of at most 0.03 per cent each, so that the sums of p2 and p3 over all words stay within 0.06 per cent of 1.

A trie is forward: level 1 contexts u, level 2 the words v after u, level 3 the words w after (u, v). Levels are
Elias-Fano sequences in one file in the shared folder, mapped for lookups and never decoded: u is found in level 1; the
monotone pointers give its range of level 2, in which v is searched relative to u by successor search; that entry's
pointers give the range of level 3 for w. The codes lie beside the levels.

Blocks of documents go through two exchanges (``_exchange``). The first adds up words: it returns each word's count and a
number of its own, dealt by the shards, and gives N and V. The second asks for n-grams of numbered words: a shard owns all
successors of a context (u, v), adds up the blocks' counts, builds its trie and answers from it with codes. So n-grams are
exact given the words, which are told apart by 64-bit hashes. What is shuffled is pre-aggregated per block. The
successors of a context of two frequent words are dealt to several parts, as many as the rarer word has 256ths of the
tokens; each part gets the context's whole count.

Words are ``[^\\x20\\x09-\\x0D]+`` with A-Z lower-cased; null and empty texts are one end token; repeated rows count each; an
empty table gives no rows; further columns stay out. Ids may be of any type; the split is by crc32 of the id as text (a
null id is no training row). A word without training occurrence is unknown: it has p1 and backs off as a context. More than 2^32 distinct
training words are an error.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tessella.llm._blocks import get_block, pack_sorted, put_block, unpack_sorted
from tessella.llm._exchange import ASKED_DDL, FAN, KeyCounts, Radix, ask_rows, exchange, framed, pack_small, unframed, unpack_small
from tessella.llm._store import SMALL_BATCHES, _fs, parts_for, put, saved, shared_dir, whole
from tessella.llm._words import NON_SPACE, Words, gathered, mix, trim
from tessella.llm.elias_fano import EliasFano

_U = np.uint64
_LOW = _U(0xFFFFFFFF)
#: Hash of the end token: no word's, but by chance.
END = _U(0x452821E638D01377)
#: Number of what stands before a text; unknown words have the number 0.
BEGIN = 0xFFFFFFFF
#: Codes per decade.
STEPS = 4000
#: Into how many parts the successors of a context are dealt at most, as a power of two.
PART_BITS = 6
CODEBOOK = np.append(0.0, 10.0 ** (-np.arange(65535) / STEPS))


def quantise(p: np.ndarray) -> np.ndarray:
    """16-bit codes of probabilities: 0 for 0, else 1 for 1 and one more for each 1/4000 of a decade below."""
    some = p > 0
    code = np.rint(-np.log10(np.where(some, p, 1)) * STEPS)
    return np.where(some, 1 + np.clip(code, 0, 65534), 0).astype(np.uint16)


class WordNumbers(KeyCounts):
    """Answers a word with its training count and its number (0: unknown): rank in its shard, times shards, plus shard.

    Ranks are by falling count, so that common words have small numbers, which take less to send.
    """

    kinds = (np.int64, np.int64)

    def __init__(self, shards: int):
        self.shards = shards

    def values(self, keys: np.ndarray, total: np.ndarray, dest: int) -> tuple[list[np.ndarray], tuple[int, int, int]]:
        known = total > 0
        rank = np.empty(len(keys), np.int64)
        rank[np.lexsort((keys, -total))] = np.arange(len(keys))
        number = np.where(known, rank * self.shards + dest + 1, 0)
        if int(number.max(initial=0)) >= BEGIN:
            raise ValueError("more than 2^32 distinct words")
        return [total, number], (int(total.sum()), int(known.sum()), int(total[keys == END].sum()))


@dataclass
class Grams:
    """A question: places (u, v, part) in order with the count of u, their own count and their successors with counts.

    ``place`` is u << 32 | v; ``of`` is each successor's place; ``u`` lists the distinct u, ``ctx`` each place's.
    """

    place: np.ndarray
    part: np.ndarray
    cu: np.ndarray
    count: np.ndarray
    of: np.ndarray
    w: np.ndarray
    cw: np.ndarray

    def __post_init__(self):
        high = self.place >> _U(32)
        new = np.append(True, high[1:] != high[:-1]) if len(high) else np.zeros(0, bool)
        self.u, self.ctx, self.first_u = high[new], np.cumsum(new) - 1, np.flatnonzero(new)

    def owner(self) -> np.ndarray:
        return mix(self.place * _U(0x9E3779B97F4A7C15) + self.part.astype(_U) * _U(0xC2B2AE3D27D4EB4F))

    def taken(self, at: np.ndarray, kids: np.ndarray, where: np.ndarray) -> Grams:
        """The places ``at`` (in order) with their successors ``kids``; ``where`` is an array of scratch numbers."""
        where[at] = np.arange(len(at))
        return Grams(self.place[at], self.part[at], self.cu[at], self.count[at], where[self.of[kids]], self.w[kids], self.cw[kids])

    def blob(self) -> bytes:
        per = lambda x, n: pack_small(np.bincount(x, minlength=n))
        return framed([pack_sorted(self.u), pack_small(self.cu[self.first_u]), per(self.ctx, len(self.u)), pack_small(self.place & _LOW), pack_small(self.part), pack_small(self.count), per(self.of, len(self.place)), pack_small(self.w), pack_small(self.cw)])

    @staticmethod
    def of_blob(blob: bytes) -> Grams:
        u, cu, n_u, v, part, count, n_w, w, cw = unframed(blob)
        n_u = unpack_small(n_u)
        place = (np.repeat(unpack_sorted(u, _U), n_u) << _U(32)) | unpack_small(v, _U)
        return Grams(place, unpack_small(part, np.uint8), np.repeat(unpack_small(cu), n_u), unpack_small(count), np.repeat(np.arange(len(place)), unpack_small(n_w)), unpack_small(w, _U), unpack_small(cw))

    @staticmethod
    def merged(blobs: Iterable[bytes]) -> tuple[Grams, list[np.ndarray], list[np.ndarray]]:
        """All questions as one, counts added up, and for each of them where its places and its successors are in it."""
        qs = [Grams.of_blob(b) for b in blobs]
        place, part = np.concatenate([q.place for q in qs]), np.concatenate([q.part for q in qs])
        order = np.lexsort((part, place)) if part.any() else np.argsort(place)
        p, r = place[order], part[order]
        new = np.append(True, (p[1:] != p[:-1]) | (r[1:] != r[:-1])) if len(p) else np.zeros(0, bool)
        number = np.empty(len(p), np.int32)
        number[order] = np.cumsum(new, dtype=np.int32) - 1
        begin = np.cumsum([len(q.place) for q in qs])
        key = np.concatenate([(number[b - len(q.place) + q.of].astype(_U) << _U(32)) | q.w for b, q in zip(begin, qs, strict=True)])
        cw = np.concatenate([q.cw for q in qs])
        cu, count = np.concatenate([q.cu for q in qs])[order][new], np.bincount(number, np.concatenate([q.count for q in qs]), int(new.sum())).astype(np.int64)
        ends = np.cumsum([len(q.w) for q in qs])
        del qs, place, part, order
        key, kid = _numbered(key)
        cw = np.bincount(kid, cw, len(key)).astype(np.int64)
        return Grams(p[new], r[new], cu, count, (key >> _U(32)).astype(np.int64), key & _LOW, cw), np.split(number, begin[:-1]), np.split(kid, ends[:-1])

    def located(self, q: Grams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Where the distinct u, places and successors of ``q``, a part of this question, are in it."""
        at = np.searchsorted(self.place, q.place)
        while len(bad := np.flatnonzero(self.part[at] != q.part)):
            at[bad] += 1
        key = (self.of.astype(_U) << _U(32)) | self.w
        return np.searchsorted(self.u, q.u), at, np.searchsorted(key, (at[q.of].astype(_U) << _U(32)) | q.w)


class NgramTrie:
    """The trie of one shard over a mapped buffer."""

    def __init__(self, buffer: np.ndarray):
        parts, at = [], 72
        for n in buffer[:72].view(np.int64).tolist():
            parts.append(buffer[at : at + n])
            at += n
        self.level1, self.ptr2, self.level2, self.ptr3, self.level3 = map(EliasFano, parts[:5])
        self.g2, self.a2, self.g3, self.a3 = (x.view(np.uint16) for x in parts[5:])

    @staticmethod
    def build(q: Grams, m2: float, m3: float) -> bytes:
        """From the added-up question of a shard. Level 1 has every context asked about (all occur in training), the
        other levels only what occurs in training."""
        on, kid = q.count > 0, q.cw > 0
        node = np.cumsum(on) - 1
        ctx, count, cu = q.ctx[on], q.count[on], q.cu[on]
        of, w, cw = node[q.of[kid]], q.w[kid], q.cw[kid]
        v = ((q.place[on] & _LOW) << _U(PART_BITS)) | q.part[on].astype(_U)
        levels = [
            EliasFano.encode(q.u),
            EliasFano.encode(np.searchsorted(ctx, np.arange(len(q.u) + 1))),
            EliasFano.encode((ctx.astype(_U) << _U(32 + PART_BITS)) | v),
            EliasFano.encode(np.searchsorted(of, np.arange(len(v) + 1))),
            EliasFano.encode((of.astype(_U) << _U(32)) | w),
        ]
        first = q.cu[q.first_u]
        codes = [quantise(x).view(np.uint8) for x in (m2 / (first + m2), count / (cu + m2), m3 / (count + m3), cw / (count[of] + m3))]
        pad = [np.append(x, np.zeros(-len(x) % 8, np.uint8)) for x in (*levels, *codes)]
        return np.array([len(x) for x in pad], np.int64).tobytes() + b"".join(x.tobytes() for x in pad)

    def range2(self, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.ptr2.access(c).astype(np.int64), self.ptr2.access(c + 1).astype(np.int64)

    def range3(self, k: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.ptr3.access(k).astype(np.int64), self.ptr3.access(k + 1).astype(np.int64)

    def lookup(self, q: Grams) -> list[np.ndarray]:
        """Codes g2 of the distinct u, a2 and g3 of the places, a3 of the successors; 0 where there is none."""
        zero = np.zeros(len(q.u), np.int64)
        c, has = self.level1.find(zero, zero + self.level1.n, q.u)
        g2 = _codes(self.g2, c, has)
        lo, hi = zero, zero.copy()
        lo[has], hi[has] = self.range2(c[has])
        value = (c[q.ctx].astype(_U) << _U(32 + PART_BITS)) | ((q.place & _LOW) << _U(PART_BITS)) | q.part.astype(_U)
        k, has = self.level2.find(lo[q.ctx], hi[q.ctx], value)
        lo, hi = np.zeros(len(k), np.int64), np.zeros(len(k), np.int64)
        lo[has], hi[has] = self.range3(k[has])
        t, hit = self.level3.find(lo[q.of], hi[q.of], (k[q.of].astype(_U) << _U(32)) | q.w)
        return [g2, _codes(self.a2, k, has), _codes(self.g3, k, has), _codes(self.a3, t, hit)]


def _codes(codes: np.ndarray, at: np.ndarray, has: np.ndarray) -> np.ndarray:
    out = np.zeros(len(at), np.uint16)
    out[has] = codes[at[has]]
    return out


def _residual(code: np.ndarray, guess: np.ndarray) -> np.ndarray:
    """0 for code 0, else 1 and on: the signed difference to a guess, near 0 first."""
    d = code.astype(np.int64) - guess
    return np.where(code > 0, 1 + np.where(d >= 0, 2 * d, -2 * d - 1), 0)


def _restored(residual: np.ndarray, guess: np.ndarray) -> np.ndarray:
    r = residual - 1
    return np.where(residual > 0, guess + np.where(r % 2 == 0, r // 2, -(r + 1) // 2), 0).astype(np.uint16)


class GramShards:
    """The exchange's kind for n-grams.

    Answers travel as differences: of g2 to what the asker's count of u gives, of a2 to g2 and of a3 to g3, as an n-gram
    that occurs once is always as far from its context's weight.
    """

    def __init__(self, base: str, m2: float, m3: float, keep: bool):
        self.base, self.m2, self.m3, self.keep = base, m2, m3, keep

    def merge(self, blobs: list[bytes]) -> Grams:
        return Grams.merged(blobs)[0]

    @staticmethod
    def _dealt(q: Grams, radix: Radix, level: int) -> tuple[np.ndarray, ...]:
        """(places by digit, where each digit begins; successors in the order of these places, where each digit begins)."""
        order, cut = radix.dealt(q.owner(), level)
        place = np.empty(len(q.place), _U)
        place[order] = np.arange(len(order))
        key = np.sort((place[q.of] << _U(32)) | np.arange(len(q.of), dtype=_U))
        return order, cut, (key & _LOW).astype(np.int64), np.searchsorted(key, cut.astype(_U) << _U(32))

    def split(self, q: Grams, radix: Radix, level: int) -> Iterator[tuple[int, bytes]]:
        order, cut, kids, ends = self._dealt(q, radix, level)
        where = np.empty(len(q.place), np.int64)
        for s in range(radix.fans[level]):
            at = order[cut[s] : cut[s + 1]]
            if len(at):
                yield s, q.taken(at, kids[ends[s] : ends[s + 1]], where).blob()

    def serve(self, dest: int, blobs: list[bytes]) -> tuple[list[bytes], tuple[int, int, int]]:
        every, places, kids = Grams.merged(blobs)
        uri = put(f"{self.base}/tries/shard-{dest:08d}.trie", NgramTrie.build(every, self.m2, self.m3))
        g2, a2, g3, a3 = NgramTrie(np.frombuffer(whole(uri), np.uint8)).lookup(every)
        out = []
        for b, place, kid in zip(blobs, places, kids, strict=True):
            q = Grams.of_blob(b)
            out.append(self._told(q, [g2[every.ctx[place[q.first_u]]], a2[place], g3[place], a3[kid]]))
        if not self.keep:
            fs, path = _fs(uri)
            fs.delete_file(path)
        return out, (0, 0, 0)

    def reply(self, merged: Grams, values: list[np.ndarray], blob: bytes) -> bytes:
        u, place, kid = merged.located(q := Grams.of_blob(blob))
        return self._told(q, [v[at] for v, at in zip(values, (u, place, place, kid), strict=True)])

    def _told(self, q: Grams, codes: list[np.ndarray]) -> bytes:
        g2, a2, g3, a3 = codes
        return framed(map(pack_small, (_residual(g2, self._guess(q)), _residual(a2, g2[q.ctx]), g3, _residual(a3, g3[q.of]))))

    def _heard(self, q: Grams, blob: bytes) -> list[np.ndarray]:
        g2, a2, g3, a3 = (unpack_small(b) for b in unframed(blob))
        g2 = _restored(g2, self._guess(q))
        return [g2, _restored(a2, g2[q.ctx]), g3.astype(np.uint16), _restored(a3, g3[q.of])]

    def _guess(self, q: Grams) -> np.ndarray:
        return quantise(self.m2 / (q.cu[q.first_u] + self.m2))

    def collect(self, q: Grams, radix: Radix, level: int, parts: Iterable[tuple[int, bytes]]) -> list[np.ndarray]:
        order, cut, kids, ends = self._dealt(q, radix, level)
        g2, a2, g3, a3 = (np.zeros(n, np.uint16) for n in (len(q.u), len(q.place), len(q.place), len(q.w)))
        where = np.empty(len(q.place), np.int64)
        for s, blob in parts:
            at, kid = order[cut[s] : cut[s + 1]], kids[ends[s] : ends[s + 1]]
            sub = q.taken(at, kid, where)
            g2[q.ctx[at[sub.first_u]]], a2[at], g3[at], a3[kid] = self._heard(sub, blob)
        return [g2, a2, g3, a3]


def _numbered(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values, sorted, and the number of each value's; as np.unique, with half of its memory."""
    order = np.argsort(x).astype(np.int32)
    x = x[order]
    new = np.append(True, x[1:] != x[:-1]) if len(x) else np.zeros(0, bool)
    number = np.empty(len(x), np.int32)
    number[order] = np.cumsum(new, dtype=np.int32) - 1
    return x[new], number


class Tokens:
    """The tokens of a block with their numbers, and the n-grams that they make."""

    def __init__(self, word: np.ndarray, n_words: np.ndarray, count: np.ndarray, number: np.ndarray, train: np.ndarray, n: int, texts: int):
        """``word``: each token's place in the block's vocabulary; ``count`` and ``number`` by vocabulary; ``train`` by document."""
        self.word, self.count, self.n_words = word, count, n_words
        begin = np.cumsum(n_words) - n_words
        num = number.astype(np.uint32)[word]
        before = np.append(np.uint32(BEGIN), num[:-1])[: len(num)]
        before[begin] = BEGIN
        before_is_word = before != BEGIN
        trained = np.repeat(train, n_words)
        # places: (word before, word) of each token, and (BEGIN, BEGIN)
        asked = np.flatnonzero(before).astype(np.int32)
        root = (_U(BEGIN) << _U(32)) | _U(BEGIN)
        key, inverse = _numbered(np.append((before[asked].astype(_U) << _U(32)) | num[asked], root))
        del before
        pair = np.bincount(inverse[:-1][trained[asked]], minlength=len(key))
        pair[-1] = train.sum()
        self.at = np.full(len(num), -1, np.int32)
        self.at[asked] = inverse[:-1]
        del inverse
        cu, cv = np.full(len(key), texts), np.full(len(key), texts)
        cv[self.at[asked]] = count[word[asked]]
        inner = asked[before_is_word[asked]]
        cu[self.at[inner]] = count[word[inner - 1]]
        del asked, inner, before_is_word
        self.parts = 1 + np.minimum((1 << PART_BITS) - 1, np.minimum(cu, cv) * 256 // max(n, 1))
        self.parts[(key & _LOW) == 0] = 1
        self.first = np.cumsum(self.parts) - self.parts
        # contexts: the place of the token before, if both its words are known
        self.context = np.append(np.int32(-1), np.where(num[:-1] > 0, self.at[:-1], np.int32(-1)))[: len(num)]
        self.context[begin] = len(key) - 1
        self.kids = np.flatnonzero((self.context >= 0) & (num > 0)).astype(np.int32)
        part = num[self.kids] % self.parts[self.context[self.kids]]
        kid, self.kid_of = _numbered(((self.first[self.context[self.kids]] + part).astype(_U) << _U(32)) | num[self.kids])
        del part, num
        cw = np.bincount(self.kid_of[trained[self.kids]], minlength=len(kid))
        many = np.repeat(np.arange(len(key)), self.parts)
        self.grams = Grams(key[many], (np.arange(len(many)) - self.first[many]).astype(np.uint8), cu[many], pair[many], (kid >> _U(32)).astype(np.int64), kid & _LOW, cw)

    def scores(self, codes: list[np.ndarray], n: int, types: int) -> tuple[np.ndarray, np.ndarray]:
        """log10 of p1 and of p3 of each token."""
        g2, a2, g3, a3 = (CODEBOOK[x] for x in codes)
        p1 = ((self.count + 1) / (n + types + 1))[self.word]
        asked = self.at >= 0
        place = self.first[self.at[asked]]
        p = p1.copy()
        p[asked] = a2[place] + g2[self.grams.ctx[place]] * p1[asked]
        inside = self.context >= 0
        weight = g3[self.first[self.context[inside]]]
        p[inside] *= np.where(weight > 0, weight, 1)  # a context that does not occur backs off whole
        p[self.kids] += a3[self.kid_of]
        return np.log10(p1), np.log10(p)


def lm_scores(docs: DataFrame, held_out: Column, id_col: str = "doc_id", text_col: str = "text", m2: float = 8.0, m3: float = 4.0, keep_tries: bool = True, block_bytes: int = 6 << 20, shard_input: int = 4 << 20, fan: int = FAN) -> DataFrame:
    """One row per row of ``docs``: id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    ``keep_tries`` leaves the shards' files in the shared folder; else each goes once its shard has answered.
    """
    base, radix = shared_dir(docs.sparkSession, "lm"), Radix(parts_for(docs, shard_input), fan)
    kind, name = docs.schema[id_col].dataType.simpleString(), id_col.replace("`", "``")
    numbers, grams = WordNumbers(radix.shards), GramShards(base, m2, m3, keep_tries)

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for seq, t in enumerate(gathered(batches, "text", block_bytes)):
            w = Words(t["text"], NON_SPACE)
            n_words = np.diff(w.first) + 1
            word = np.full(int(n_words.sum()), END)
            word[np.arange(len(w.hash)) + w.doc] = w.hash
            del w
            keys, word = _numbered(word)
            often = np.argsort(-np.bincount(word), kind="stable")  # tokens as ranks by local count: smaller files
            rank = np.empty(len(keys), np.int32)
            rank[often] = np.arange(len(keys), dtype=np.int32)
            held = np.array(t["held_out"].to_pylist(), bool)
            count = np.bincount(word, np.repeat(~held, n_words), len(keys)).astype(np.int64)
            uri = put_block(f"{base}/blocks", pa.table({"id": t["id"], "held_out": t["held_out"], "n_words": pa.array(n_words)}), f"{TaskContext.get().partitionId()}-{seq}-")
            put(f"{uri}.words", framed([pack_sorted(keys), pack_small(often), pack_small(rank[word])]))
            del word
            yield from ask_rows(uri, 0, numbers.split((keys, count), radix, 0))
        trim()

    plain = docs.select(F.col(f"`{name}`").alias("id"), F.coalesce(held_out, F.lit(True)).alias("held_out"), F.col(text_col).alias("text"))
    counts = saved(exchange(plain.mapInArrow(words, ASKED_DDL), numbers, radix, base, 0.5), "lm-words", SMALL_BATCHES)
    n, types, texts = (int(x or 0) for x in counts.agg(F.sum("n1"), F.sum("n2"), F.sum("n3")).first())

    def opened(uri: str, known: bytes) -> tuple[pa.Table, Tokens]:
        t, (_, often, word) = get_block(uri), unframed(whole(f"{uri}.words"))
        count, number = (unpack_small(b) for b in unframed(known))
        train = ~np.array(t["held_out"].to_pylist(), bool)
        return t, Tokens(unpack_small(often, np.int32)[unpack_small(word, np.int32)], t["n_words"].to_numpy(), count, number, train, n, texts)

    def ask(group: pa.Table) -> pa.Table:
        trim()
        uri = group["block"][0].as_py()
        keys = unpack_sorted(unframed(whole(f"{uri}.words"))[0], _U)
        got = numbers.collect((keys,), radix, 0, zip(group["dest"].to_pylist(), group["blob"].to_pylist(), strict=True))
        known = framed(map(pack_small, got))
        put(f"{uri}.known", known)
        return pa.Table.from_batches(list(ask_rows(uri, 0, grams.split(opened(uri, known)[1].grams, radix, 0))))

    asks = counts.select("block", "dest", "blob").repartition(2 * radix.shards, "block").groupBy("block").applyInArrow(ask, ASKED_DDL)
    answers = exchange(asks, grams, radix, base).select("block", "dest", "blob")

    def score(group: pa.Table) -> pa.Table:
        trim()
        uri = group["block"][0].as_py()
        t, tokens = opened(uri, whole(f"{uri}.known").to_pybytes())
        codes = grams.collect(tokens.grams, radix, 0, zip(group["dest"].to_pylist(), group["blob"].to_pylist(), strict=True))
        low, high = tokens.scores(codes, n, types)
        doc = np.repeat(np.arange(t.num_rows), tokens.n_words)
        total = lambda x: np.bincount(doc, x, t.num_rows)
        cols = [t["id"], t["held_out"], t["n_words"].cast(pa.int64()), pa.array(total((tokens.count > 0)[tokens.word]).astype(np.int64)), pa.array(np.full(t.num_rows, n), pa.int64()), pa.array(total(low)), pa.array(total(high))]
        return pa.table(cols, names=[id_col, "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return answers.repartition(2 * radix.shards, "block").groupBy("block").applyInArrow(score, f"`{name}` {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def op2_ngram_trie(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return lm_scores(docs, F.crc32(F.col("doc_id").cast("string")) % 7 == 2, keep_tries=False)
