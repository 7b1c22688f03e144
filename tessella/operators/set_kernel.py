"""Similar sets of a group that shares a token, by counting in arrays: what a join on tokens would deal out pair by pair."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Tokens that two sets must share in their prefixes, the group's own with them, before the whole sets are compared.
SHARE = 4
#: Pairs that are compared at once.
_BATCH = 1 << 18


def _bits(row: np.ndarray, tok: np.ndarray, rows: int, words: int) -> np.ndarray:
    """(words, rows) of 64 bits: the tokens of each row."""
    out = np.zeros(words * rows, np.uint64)
    np.bitwise_or.at(out, (tok >> 6) * rows + row, np.uint64(1) << (tok & 63).astype(np.uint64))
    return out.reshape(words, rows)


def _expanded(ids: pa.ListArray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, pa.Array, pa.Array]:
    """Every id of row a[i] with every id of row b[i]: (i, id, id)."""
    first, values = ids.offsets.to_numpy(), ids.values
    m = np.diff(first)
    each = m[a] * m[b]
    i = np.repeat(np.arange(len(a)), each)
    k = np.arange(len(i)) - np.repeat(np.cumsum(each) - each, each)
    return i, values.take(pa.array(first[a[i]] + k // m[b[i]])), values.take(pa.array(first[b[i]] + k % m[b[i]]))


def _ids(ids: pa.ListArray, one: pa.Array) -> pa.ListArray:
    """Lists of ids; of no list the single id ``one``."""
    none = ids.is_null().to_numpy(zero_copy_only=False)
    size = np.where(none, 1, ids.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)).astype(np.int64)
    first = np.append(0, np.cumsum(size))
    source = np.zeros(first[-1], np.int64)
    several = np.repeat(~none, size)
    source[several] = np.arange(several.sum())
    source[~several] = len(ids.flatten()) + np.flatnonzero(none)
    return pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.concat_arrays([ids.flatten(), one]).take(pa.array(source)))


def similar_sets(t: pa.Table, threshold: float, measure: str, schema: pa.Schema) -> pa.Table:
    """(l, r, many_l, many_r, common, nl, nr) of the sets of a group that are alike enough, where the group's token is the first that
    they share: so each pair comes from one group.

    ``t``: class, ids, many, n, at (the place of the group's token), seeks, found (roles of the set: the larger one of a pair
    seeks, the smaller one is found), fresh (null: every pair counts), seek_size, found_size (lengths of prefixes with ``SHARE``
    tokens to be shared), least (the least overlap of a set that seeks), toks (rare ones first); ids null where the class is the only one."""
    t = t.take(pc.sort_indices(t, [("n", "ascending"), ("class", "ascending")])).combine_chunks()
    col = lambda c: t[c].to_numpy()
    one = lambda c: t[c].chunk(0) if t[c].num_chunks else pa.array([], t.schema.field(c).type)
    m, n, at = len(t), col("n").astype(np.int64), col("at").astype(np.int64)
    fresh = None if t["fresh"].null_count else col("fresh")
    toks = one("toks").flatten().to_numpy()
    row = np.repeat(np.arange(m), n)
    place = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
    _, tok, count = np.unique(toks, return_inverse=True, return_counts=True)
    kept = count > 1  # the others are not shared
    keep = kept[tok]
    row, place, tok = row[keep], place[keep], (np.cumsum(kept) - 1)[tok[keep]]
    words = (int(kept.sum()) + 63) // 64
    whole = _bits(row, tok, m, words)
    before = place < at[row]
    early = _bits(row[before], tok[before], m, words)

    found, seeks = np.flatnonzero(col("found")), col("seeks")
    if not len(found):
        return schema.empty_table()
    of = np.full(m, -1)
    of[found] = np.arange(len(found))
    x = (of[row] >= 0) & (place > at[row]) & (place < col("found_size")[row])
    order = np.argsort(tok[x], kind="stable")
    lists = of[row[x]][order].astype(np.int32)
    begin = np.append(0, np.cumsum(np.bincount(tok[x], minlength=int(kept.sum())))).tolist()
    x = seeks[row] & (place > at[row]) & (place < col("seek_size")[row])
    mine, start = tok[x].tolist(), np.append(0, np.cumsum(np.bincount(row[x], minlength=m))).tolist()

    ratio = threshold if measure == "jaccard" else threshold * threshold
    # of the sets found before a set (smaller, or as large and earlier): those large enough, and whether any can share what it must
    smallest = np.searchsorted(n[found], n * ratio - 1e-9)
    upto = np.searchsorted(found, np.arange(m))
    need = lambda x, y: (x + y) * (threshold / (1 + threshold)) if measure == "jaccard" else threshold * np.sqrt(x * y)
    low = n[found][np.minimum(smallest, len(found) - 1)]
    go = np.flatnonzero(seeks & (smallest < upto) & (need(n, low) <= n - at + 1e-6))
    more = np.minimum(SHARE, col("least")).astype(np.int64) - 1
    left_found = n[found] - at[found]
    outs, ls, rs, held = [], [], [], 0

    def compare() -> None:
        a = np.repeat(np.array(ls_i, np.int64), [len(c) for c in ls])
        f = np.concatenate(ls)
        least = need(n[a], n[found[f]])
        ok = np.minimum(n[a] - at[a], left_found[f]) >= least - 1e-6
        if fresh is not None:
            ok &= fresh[a] | fresh[found[f]]
        a, b, least = a[ok], found[f[ok]], least[ok]
        common = np.zeros(len(a), np.int64)
        for w in whole:
            common += np.bitwise_count(w[a] & w[b])
        ok = common >= least - 1e-6
        a, b, common = a[ok], b[ok], common[ok]
        apart = np.ones(len(a), bool)
        for w in early:
            apart &= (w[a] & w[b]) == 0
        outs.append((a[apart], b[apart], common[apart]))

    ls_i: list[int] = []
    for i, lo, hi, k in zip(go.tolist(), smallest[go].tolist(), upto[go].tolist(), more[go].tolist(), strict=True):
        if k <= 0:
            c = np.arange(lo, hi)
        else:
            parts = [lists[begin[x] : begin[x + 1]] for x in mine[start[i] : start[i + 1]]]
            if not parts:
                continue
            c = np.flatnonzero(np.bincount(np.concatenate(parts), minlength=hi)[lo:hi] >= k) + lo
        if len(c):
            ls.append(c)
            ls_i.append(i)
            held += len(c)
            if held > _BATCH:
                compare()
                ls, ls_i, held = [], [], 0
    if ls:
        compare()
    if not outs:
        return schema.empty_table()
    a, b, common = (np.concatenate(o) for o in zip(*outs, strict=True))
    i, l, r = _expanded(_ids(one("ids"), one("class")), a, b)
    many = col("many")
    return pa.table([l, r, pa.array(many[a[i]]), pa.array(many[b[i]]), pa.array(common[i].astype(np.int32)), pa.array(n[a[i]].astype(np.int32)), pa.array(n[b[i]].astype(np.int32))], schema=schema)
