"""Results of queries over an amplified relation, without making its rows.

A copy of a row (variation.amplify) keeps the row's entity and predicate values; only its measures grow, by hashes of its
key. So a row's copies are worked out and folded, to their greatest value or their sum, where the row is read; where the
greatest is asked, only copies that can still be among a query's first k. The rows
of an entity lie in one bucket of the stored base, so each bucket is answered on its own and a task passes on no more than
the first k entities of a query: nothing is shuffled by entity, and no copy is written."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DecimalType

from ranklens.operators import buckets, validate
from ranklens.sources.ranked import Criterion, Spec, summary
from ranklens.sources.relations import RelationProfile

#: Texts hashed at once, so that a step's arrays stay in the processor's cache; copies worked out at once.
CHUNK, COPIES = 16_384, 500_000
_SHIFTS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_K = [int(abs(math.sin(i + 1)) * (1 << 32)) & 0xFFFFFFFF for i in range(64)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
#: The greatest of what variation.normal gives, whose hash has 32 bits.
RADIUS = math.sqrt(-2 * math.log(0.5 / (1 << 32)))
_PLACE = [i if i < 16 else (5 * i + 1) % 16 if i < 32 else (3 * i + 5) % 16 if i < 48 else 7 * i % 16 for i in range(64)]


def _rounds(state: list[np.ndarray], words: list, first: int, last: int) -> list[np.ndarray]:
    """MD5's rounds first to last over 16 words, each an array or, where all messages agree, a number."""
    a, b, c, d = (x.copy() for x in state)
    t = np.empty_like(a)
    for i in range(first, last):
        if i < 16:
            np.bitwise_xor(c, d, out=t), np.bitwise_and(t, b, out=t), np.bitwise_xor(t, d, out=t)
        elif i < 32:
            np.bitwise_xor(b, c, out=t), np.bitwise_and(t, d, out=t), np.bitwise_xor(t, c, out=t)
        elif i < 48:
            np.bitwise_xor(b, c, out=t), np.bitwise_xor(t, d, out=t)
        else:
            np.bitwise_not(d, out=t), np.bitwise_or(t, b, out=t), np.bitwise_xor(t, c, out=t)
        np.add(t, a, out=t)
        word, shift = words[_PLACE[i]], _SHIFTS[i // 16][i % 4]
        if isinstance(word, int):
            np.add(t, np.uint32((word + _K[i]) & 0xFFFFFFFF), out=t)
        else:
            np.add(t, word, out=t), np.add(t, np.uint32(_K[i]), out=t)
        np.left_shift(t, np.uint32(shift), out=a), np.right_shift(t, np.uint32(32 - shift), out=t)
        np.bitwise_or(a, t, out=a), np.add(a, b, out=a)
        a, b, c, d = d, a, b, c
    return [a, b, c, d]


class Keys:
    """Texts of one length, hashed together with any endings."""

    def __init__(self, keys: np.ndarray):
        self.n, self.length = keys.shape
        whole = np.zeros((self.n, -(-self.length // 4) * 4), np.uint8)
        whole[:, : self.length] = keys
        self.words = list(np.ascontiguousarray(whole.view("<u4").T))
        self.start = [np.full(self.n, x, np.uint32) for x in _START]
        self.shared = min(16, self.length // 4)  # rounds that no ending changes
        self.begun = _rounds(self.start, self.words, 0, self.shared)

    def lots(self, end: bytes) -> np.ndarray:
        """The first 32 bits of md5(text + end), as sampling.lot has them."""
        at, over = divmod(self.length, 4)
        tail = bytes(over) + end + b"\x80"
        tail += bytes(-(at * 4 + len(tail) + 8) % 64) + ((self.length + len(end)) * 8).to_bytes(8, "little")
        words: list = self.words[:at] + [int.from_bytes(tail[i : i + 4], "little") for i in range(0, len(tail), 4)]
        if over:
            words[at] = self.words[at] | np.uint32(words[at])
        state = self.start
        for i in range(0, len(words), 16):
            if i + 16 == len(words):  # the last three rounds no longer change the first word, which is then the second
                last = _rounds(self.begun if i == 0 else state, words[i:], self.shared if i == 0 else 0, 61)
                return (state[0] + last[1]).byteswap()
            done = _rounds(self.begun, words[:16], self.shared, 64) if i == 0 else _rounds(state, words[i : i + 16], 0, 64)
            state = [x + y for x, y in zip(state, done, strict=True)]
        raise AssertionError("no block")

    def radius(self, end: str, seed: int) -> np.ndarray:
        """The first factor of variation.normal of text + end, which it never passes; at most RADIUS."""
        return np.sqrt(-2 * np.log((self.lots(f"{end}|{seed}".encode()) + 0.5) / float(1 << 32)))

    def turn(self, end: str, seed: int) -> np.ndarray:
        """The second factor."""
        return np.cos(2 * math.pi * ((self.lots(f"{end}|{seed + 1}".encode()) + 0.5) / float(1 << 32)))

    def normal(self, end: str, seed: int) -> np.ndarray:
        """variation.normal of text + end."""
        return self.radius(end, seed) * self.turn(end, seed)


def alike(lengths: np.ndarray) -> Iterator[np.ndarray]:
    """Places of equal length, at most CHUNK at once."""
    for length in np.unique(lengths):
        places = np.flatnonzero(lengths == length)
        yield from (places[i : i + CHUNK] for i in range(0, len(places), CHUNK))


def spread(keys: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Texts as rows of bytes, and their lengths."""
    keys = keys.cast(pa.large_binary())
    starts = np.frombuffer(keys.buffers()[1], np.int64)[keys.offset : keys.offset + len(keys) + 1]
    lengths = np.diff(starts)
    data = np.r_[np.frombuffer(keys.buffers()[2] or b"", np.uint8), np.zeros(int(lengths.max(initial=0)), np.uint8)]
    return data[starts[:-1, None] + np.arange(lengths.max(initial=0))], lengths


def numbered(copies: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The copies of so many rows at once as have about COPIES: the rows' places and the copies' numbers."""
    upto, at = np.cumsum(copies), 0
    while at < len(copies):
        before = upto[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(upto, before + COPIES, side="right")))
        of = np.repeat(np.arange(at, to), copies[at:to])
        yield of, np.arange(len(of)) - np.repeat(upto[at:to] - copies[at:to], copies[at:to]) + before + 1
        at = to


def copy_names(texts: np.ndarray, lengths: np.ndarray, of: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The copies' keys as rows of bytes, and their lengths."""
    digits = 1 + np.searchsorted(10 ** np.arange(1, 19), number, side="right")
    most = int(digits.max(initial=0))
    made = np.concatenate([texts[of], np.zeros((len(of), 1 + most), np.uint8)], axis=1)
    each, after = np.arange(len(of)), lengths[of]
    made[each, after] = ord("#")
    for place in range(most):
        some = np.flatnonzero(digits > place)
        made[some, after[some] + 1 + place] = ord("0") + number[some] // 10 ** (digits[some] - 1 - place) % 10
    return made, after + 1 + digits


@dataclass(frozen=True)
class Growth:
    """The arguments of variation.amplify."""

    mean: float = 200
    std: float = 50
    m_mean: float = 0.5
    m_std: float = 0.5
    seed: int = 11

    def copies(self, texts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """How many copies each row has beside itself."""
        out = np.zeros(len(lengths), np.int64)
        for rows in alike(lengths):
            drawn = Keys(texts[rows, : lengths[rows[0]]]).normal("", self.seed) * self.std + self.mean
            whole = np.floor(drawn)
            out[rows] = np.maximum(0, whole + (drawn - whole >= 0.5))
        return out

    def fold(self, keys: pa.Array, cents: dict[str, np.ndarray], how: str) -> dict[str, np.ndarray]:
        """Each row's measures (in cents) over itself and its copies: the greatest ('max') or their sum."""
        texts, lengths = spread(keys)
        out, join = {m: x.copy() for m, x in cents.items()}, np.maximum if how == "max" else np.add
        for of, number in numbered(self.copies(texts, lengths)):
            made, whole = copy_names(texts, lengths, of, number)
            values = {m: np.empty(len(of), np.int64) for m in cents}
            for rows in alike(whole):
                group = Keys(made[rows, : whole[rows[0]]])
                for m, x in cents.items():
                    values[m][rows] = self.value(x[of[rows]], group.normal(f"/{m}", self.seed + 7))
            first = np.flatnonzero(np.diff(of, prepend=-1))
            for m, x in values.items():
                if len(first):
                    rows = of[first]
                    out[m][rows] = join(out[m][rows], join.reduceat(x, first))
        return out

    def value(self, cents: np.ndarray, normal: np.ndarray) -> np.ndarray:
        """A copy's measure in cents, from its row's."""
        value = cents / 100.0 * (1 + np.abs(normal * self.m_std + self.m_mean))
        return np.sign(value) * np.floor(np.abs(value) * 100 + 0.5)

    def ceiling(self, cents: np.ndarray, radius: np.ndarray | float = RADIUS) -> np.ndarray:
        """What no copy's measure passes whose normal number is within radius: more by a cent and a bit than the value there."""
        return np.where(cents > 0, cents * (1 + abs(self.m_mean) + abs(self.m_std) * radius) * (1 + 1e-9) + 1, cents)

    def greatest(self, texts: np.ndarray, lengths: np.ndarray, copies: np.ndarray, measure: str, cents: np.ndarray, least: np.ndarray) -> np.ndarray:
        """Each row's measure over itself and its copies, where that is least or more; else a value of the row or of a
        copy. Half of a copy's hash says how great it may be; the other half is worked out where that is enough."""
        out, end = cents.copy(), self.seed + 7
        for of, number in numbered(copies):
            made, whole = copy_names(texts, lengths, of, number)
            radius = np.empty(len(of))
            for rows in alike(whole):
                radius[rows] = Keys(made[rows, : whole[rows[0]]]).radius(f"/{measure}", end)
            some = np.flatnonzero(self.ceiling(cents[of], radius) >= least[of])
            made, whole, radius, of = made[some], whole[some], radius[some], of[some]
            for rows in alike(whole):
                normal = radius[rows] * Keys(made[rows, : whole[rows[0]]]).turn(f"/{measure}", end)
                np.maximum.at(out, of[rows], self.value(cents[of[rows]], normal).astype(np.int64))
        return out


FOLDED = "_fid long, crit_id int, got string, value double"


def leading(growth: Growth, keys: pa.Array, codes: np.ndarray, cents: dict[str, np.ndarray], valid: dict[str, np.ndarray], picked: dict[int, np.ndarray], asked: dict[int, list[int]], crits: list[Criterion], k: int, best: dict[tuple[int, int, bool], list]) -> dict[str, np.ndarray]:
    """Growth.fold's greatest values, as far as the first k entities of falling queries depend on them.

    Values at hand (of the rows themselves, of copies worked out, of other buckets' entities) say what an entity has to
    reach at least. A row whose copies can't reach that for any query that selects it keeps its own value, which
    doesn't reach it either. While entities are few, the tenth of rows with the greatest values goes first, since it raises that bound."""
    texts, lengths = spread(keys)
    copies, out = np.full(len(codes), -1, np.int64), {}
    for m, x in cents.items():
        found, most, done = x.copy(), growth.ceiling(x), np.zeros(len(x), bool)
        asks = []
        for fid, hit in picked.items():
            ids = [i for i in asked[fid] if crits[i].a == m]
            hit = hit[valid[m][hit]] if ids else hit
            if ids and len(hit):
                asks.append((hit, np.flatnonzero(np.diff(codes[hit], prepend=-1)), [-v for v, _ in best.get((fid, ids[0], True), ())]))
        for share in (0.9, 0.0) if any(len(held) < k for *_, held in asks) else (0.0,):
            least = np.full(len(x), np.inf)
            for hit, first, held in asks:
                known = np.concatenate([np.maximum.reduceat(found[hit], first), held])
                least[hit] = np.minimum(least[hit], np.partition(known, -k)[-k] if len(known) >= k else -np.inf)
            rows = np.flatnonzero((most >= least) & ~done)
            if share and len(rows):
                rows = rows[x[rows] >= np.quantile(x[rows], share)]
            if len(rows):
                done[rows] = True
                new = rows[copies[rows] < 0]
                copies[new] = growth.copies(texts[new], lengths[new])
                found[rows] = growth.greatest(texts[rows], lengths[rows], copies[rows], m, x[rows], least[rows])
        out[m] = found
    return out


def answer(table: pa.Table, profile: RelationProfile, growth: Growth, filters: dict[int, tuple], asked: dict[int, list[int]], crits: list[Criterion], k: int, best: dict[tuple[int, int, bool], list], ways: tuple[bool, ...]) -> None:
    """Takes one bucket's rows into best: by filter, criterion and direction (falling or not) the first k (value, entity).

    asked: the criteria wanted of each filter, as places in crits. The bucket holds all rows of its entities."""
    measures = sorted({x for c in crits for x in (c.a, c.b) if x})
    names = table["_entity"].combine_chunks().dictionary_encode(null_encoding="encode")
    texts = names.dictionary.to_pylist()
    codes = names.indices.to_numpy(zero_copy_only=False)
    order = np.argsort(codes, kind="stable")
    codes = codes[order]
    valid = {m: ~table[m].combine_chunks().is_null().to_numpy(zero_copy_only=False)[order] for m in measures}
    cents = {m: pc.fill_null(table[m].combine_chunks(), 0).to_numpy(zero_copy_only=False)[order] for m in measures}
    full = all(v.all() for v in valid.values())
    place = {m: i for i, m in enumerate(measures)}
    encoded = {}
    for attr in {a for atoms in filters.values() for a, _ in atoms}:
        made = table[attr].combine_chunks().dictionary_encode()
        at = {v: i for i, v in enumerate(made.dictionary.to_pylist())}
        encoded[attr] = at, pc.fill_null(made.indices, -1).to_numpy(zero_copy_only=False)[order]
    hits: dict[tuple, np.ndarray | None] = {}
    for atom in {a for atoms in filters.values() for a in atoms}:
        at, column = encoded[atom[0]]
        hits[atom] = column == at[atom[1]] if atom[1] in at else None
    picked = {}
    for fid in asked:
        masks = [hits[a] for a in filters[fid]]
        if any(x is None for x in masks):
            continue
        hit = np.flatnonzero(np.logical_and.reduce(masks)) if masks else np.arange(len(order))
        if len(hit):
            picked[fid] = hit
    used = np.zeros(len(order), bool)  # rows of no query need no copies
    for hit in picked.values():
        used[hit] = True
    kept = np.flatnonzero(used)
    keys, some = pc.take(table["_key"].combine_chunks(), pa.array(order[kept])), {m: x[kept] for m, x in cents.items()}
    if crits[0].agg == "max" and ways == (True,):
        new = np.cumsum(used) - 1
        folded = leading(growth, keys, codes[kept], some, {m: v[kept] for m, v in valid.items()}, {fid: new[hit] for fid, hit in picked.items()}, asked, crits, k, best)
    else:
        folded = growth.fold(keys, some, "max" if crits[0].agg == "max" else "sum")
    rows = np.zeros((len(order), len(measures)), np.int64)
    for m in measures:
        rows[kept, place[m]] = folded[m]
    for fid, hit in picked.items():
        wanted, mine = asked[fid], codes[hit]
        first = np.flatnonzero(np.r_[True, mine[1:] != mine[:-1]])
        owner = mine[first]
        if full:
            parts = (np.maximum if crits[0].agg == "max" else np.add).reduceat(rows[hit], first, axis=0)
        for i in wanted:
            c = crits[i]
            if full:
                found, who = parts[:, place[c.a]] + (parts[:, place[c.b]] if c.b else 0), owner
            else:
                known = valid[c.a][hit] & (valid[c.b][hit] if c.b else True)
                of, has = mine[known], hit[known]
                if not len(of):
                    continue
                start = np.flatnonzero(np.r_[True, of[1:] != of[:-1]])
                each = rows[has, place[c.a]] + (rows[has, place[c.b]] if c.b else 0)
                found, who = (np.maximum if c.agg == "max" else np.add).reduceat(each, start), of[start]
            for falling in ways:
                held = best.setdefault((fid, i, falling), [])
                signed = -found if falling else found
                if len(held) >= k:
                    near = np.flatnonzero(signed <= held[k - 1][0])
                elif len(signed) > 4 * k:
                    near = np.flatnonzero(signed <= np.partition(signed, k - 1)[k - 1])
                else:
                    near = np.arange(len(signed))
                if len(near):
                    held += [(int(signed[j]), texts[who[j]]) for j in near]
                    held.sort(key=lambda x: (x[0], x[1] is not None, x[1] or ""))
                    del held[k:]


def _answers(profile: RelationProfile, growth: Growth, filters: dict, asked: dict, crits: list[Criterion], ids: list[int], k: int, ways: tuple[bool, ...]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[tuple[int, int, bool], list] = {}
        for table in buckets.tables(batches):
            answer(table, profile, growth, filters, asked, crits, k, best, ways)
        out = [(fid, ids[i], name, (-cents if falling else cents) / 100.0, falling) for (fid, i, falling), rows in best.items() for cents, name in rows]
        columns = list(zip(*out, strict=True)) if out else [()] * 5
        types = [pa.int64(), pa.int32(), pa.string(), pa.float64(), pa.bool_()]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["_fid", "crit_id", "got", "value", "falling"])

    return run


def cents(base: DataFrame, measure: str) -> Column:
    """A measure of two decimals at most as a whole number of cents. As double it is exact, and far cheaper, up to 15 digits."""
    kind = base.schema[measure].dataType
    if not isinstance(kind, DecimalType) or kind.scale > 2:
        raise ValueError(f"{measure} is no decimal of two places")
    if kind.precision <= 15:
        return F.rint(F.col(measure).cast("double") * 100).cast("long")
    return (F.col(measure) * 100).cast("long")


def top_entities(base: DataFrame, profile: RelationProfile, growth: Growth, filters: dict[int, tuple], asked: dict[int, list[int]], crits: list[Criterion], k: int, ways: tuple[bool, ...], key: str = "tkey") -> DataFrame:
    """_fid, crit_id, got, value, falling: of each filter and each criterion asked of it, entities of the amplified base
    among which its first k are.

    base is stored in buckets of entities and not amplified yet; a base without buckets is shuffled by entity first. All
    criteria are max, or all are sums of a measure or of two."""
    if {(c.agg, c.op) for c in crits} - {("max", ""), ("sum", ""), ("sum", "+")} or len({c.agg for c in crits}) > 1:
        raise ValueError("only max, or only sums of a measure or of two, fold over copies")
    used = sorted({i for ids in asked.values() for i in ids})
    at = {i: n for n, i in enumerate(used)}
    chosen, mine = [crits[i] for i in used], {fid: [at[i] for i in ids] for fid, ids in asked.items()}
    measures = sorted({x for c in chosen for x in (c.a, c.b) if x})
    attrs = sorted({a for fid in asked for a, _ in filters[fid]})
    text = lambda c: F.col(c).cast("string")
    firsts: dict[str, set] = {}
    if all(filters[fid] for fid in asked):  # rows that no filter's first atom has are left out by the scan
        for fid in asked:
            firsts.setdefault(filters[fid][0][0], set()).add(filters[fid][0][1])
    some = F.lit(False)
    for attr, vals in firsts.items():
        some = some | text(attr).isin(sorted(vals))
    slim = base.where(some) if firsts else base
    columns = [text(profile.entity).alias("_entity"), F.col(key).alias("_key"), *[text(a).alias(a) for a in attrs], *[cents(base, m).alias(m) for m in measures]]
    return buckets.each(slim, profile.entity, columns, _answers(profile, growth, {f: filters[f] for f in asked}, mine, chosen, used, k, ways), FOLDED + ", falling boolean")


def results(growth: Growth) -> Callable[..., DataFrame]:
    """validate.results over a base amplified by growth, from the base itself."""

    def found(base: DataFrame, profile: RelationProfile, cands: DataFrame, ranked: DataFrame, crits: list[Criterion]) -> DataFrame:
        named = validate.keyed(cands).select("list_id", "qid", "atoms", "anchor", "crit_id", "_fid")
        asks = named.select("crit_id", "_fid", "atoms").dropDuplicates(["crit_id", "_fid"]).collect()
        if not asks:
            return base.sparkSession.createDataFrame([], "list_id string, qid int, rank int, got string, value double")
        asked: dict[int, list[int]] = {}
        for r in asks:
            asked.setdefault(r["_fid"], []).append(r["crit_id"])
        lists = summary(ranked).select("list_id", "k", "descending").collect()  # a row a list
        most, ways = max(r["k"] for r in lists), tuple({bool(r["descending"]) for r in lists})
        top = top_entities(base, profile, growth, {r["_fid"]: tuple(map(tuple, r["atoms"])) for r in asks}, asked, crits, most, ways)
        return buckets.placed(top, named, ranked, most)

    return found


def hidden(base: DataFrame, profile: RelationProfile, growth: Growth, specs: list[Spec], k: int) -> list[list[tuple[int, str, float]]]:
    """(rank, entity, score) of the lists of hidden queries over the amplified base, all from one scan."""
    crits = list(dict.fromkeys(s.criterion for s in specs))
    asked = {i: [crits.index(s.criterion)] for i, s in enumerate(specs)}
    top = top_entities(base, profile, growth, {i: s.where for i, s in enumerate(specs)}, asked, crits, k, tuple({s.descending for s in specs}))
    rows, out = top.collect(), []  # at most k rows a query and task
    for i, s in enumerate(specs):
        mine = sorted(((r["value"] * (-1 if s.descending else 1), r["got"]) for r in rows if r["_fid"] == i and r["falling"] == s.descending), key=lambda x: (x[0], x[1] is not None, x[1] or ""))
        out.append([(n, got, value * (-1 if s.descending else 1)) for n, (value, got) in enumerate(mine[:k], 1)])
    return out
