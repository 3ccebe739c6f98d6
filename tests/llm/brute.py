"""Plain Python versions of the operators, for small tables."""

from __future__ import annotations

import base64
import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import xxhash

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def ascii_lower(t: str) -> str:
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def simhash(t: str | None, k: int = 3) -> int:
    w = WORD.findall(ascii_lower(t or ""))
    if not w:
        return 0
    grams = [" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))]
    hs = [xxhash.xxh64_intdigest(g.encode(), seed=42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def components(rows: list[tuple[int, str | None]], radius: int = 3, k: int = 3) -> dict[int, tuple[str, int]]:
    fp = {i: simhash(t, k) for i, t in rows}
    up = {i: i for i in fp}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    ids = sorted(fp)
    by: dict[int, list[int]] = defaultdict(list)
    for i in ids:
        by[fp[i]].append(i)
    keys = list(by)
    for a in range(len(keys)):
        for x in by[keys[a]][1:]:
            up[max(find(x), find(by[keys[a]][0]))] = min(find(x), find(by[keys[a]][0]))
        for b in range(a):
            if (keys[a] ^ keys[b]).bit_count() <= radius:
                x, y = find(by[keys[a]][0]), find(by[keys[b]][0])
                up[max(x, y)] = min(x, y)
    return {i: (f"{fp[i]:016x}", find(i)) for i in ids}


def warc(rows: list[tuple[int, str | None]]) -> dict[int, tuple]:
    first: dict[bytes, int] = {}
    for p, h in sorted(rows):
        first.setdefault((h or "").encode(), p)
    out = {}
    for p, h in rows:
        b = (h or "").encode()
        rev = first[b] != p
        out[p] = (len(b), base64.b32encode(hashlib.sha1(b).digest()).decode(), "revisit" if rev else "response", first[b] if rev else None)
    return out


def crc(t: str | None) -> int:
    return zlib.crc32((t or "").encode())


def repeats(rows: list[tuple[int, str | None]], width: int = 35) -> dict[int, tuple[int, int, str]]:
    words = {i: WORD.findall(t or "") for i, t in rows}
    seen = Counter(tuple(w[i : i + width]) for w in words.values() for i in range(len(w) - width + 1))
    out = {}
    for d, w in words.items():
        gone = set()
        for i in range(len(w) - width + 1):
            if seen[tuple(w[i : i + width])] > 1:
                gone.update(range(i, i + width))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out[d] = (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


LICENSE_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}


def licenses(t: str | None) -> tuple[int, int, int | None, int | None, str]:
    w = LICENSE_WORD.findall(ascii_lower(t or ""))
    at, labels = [], set()
    for p, lab in PHRASES.items():
        p = p.split()
        for i in range(len(w) - len(p) + 1):
            if w[i : i + len(p)] == p:
                at.append(i)
                labels.add(lab)
    return len(w), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(labels))


def passages(rows: list[tuple[int, str | None]], min_chars: int = 40) -> dict[int, list[int]]:
    """Lines of each document in runs of lines whose every neighbouring pair stands together earlier."""
    seen, out = set(), {}
    for d, t in sorted(rows, key=lambda x: x[0]):
        lines = (t or "").split("\n")
        at = [i for i, x in enumerate(lines) if x.strip(" \t\n\x0b\x0c\r")]
        runs: list[list[int]] = []
        for a, z in zip(at, at[1:], strict=False):
            s = "\n".join(lines[a : z + 1])
            if s in seen:
                if runs and runs[-1][1] == a:
                    runs[-1][1] = z
                else:
                    runs.append([a, z])
            seen.add(s)
        out[d] = [i for a, z in runs if len("\n".join(lines[a : z + 1]).strip(" \t\n\x0b\x0c\r")) >= min_chars for i in range(a, z + 1)]
    return out


def jaccard(a: str, b: str, k: int = 5) -> float:
    x, y = ({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} for w in (WORD.findall(ascii_lower(t)) for t in (a, b)))
    return len(x & y) / len(x | y)


MARKUP = re.compile(r"<<(beginOptional|endOptional|var;[^>]*)>>")


def parsed(template: str) -> list:
    """A template as nested parts: words, lists of parts that may be left out, and (least, most) numbers of any words."""
    stack = [[]]
    pieces = [*MARKUP.split(template), ""]  # text and markup in turn
    for text, mark in zip(pieces[::2], pieces[1::2], strict=True):
        stack[-1] += LICENSE_WORD.findall(ascii_lower(text))
        if mark == "beginOptional":
            stack.append([])
        elif mark == "endOptional":
            part = stack.pop()
            stack[-1].append(part)
        elif mark:
            low, high = re.search(r"words=(\d+)-(\d+)", mark).groups()
            stack[-1].append((int(low), int(high)))
    return stack[0]


def ends(parts: list, words: list[str], at: set[int]) -> set[int]:
    """Where parts can end that begin at one of the given words."""
    for p in parts:
        if isinstance(p, str):
            at = {i + 1 for i in at if i < len(words) and words[i] == p}
        elif isinstance(p, list):
            at = at | ends(p, words, at)
        else:
            at = {i + k for i in at for k in range(p[0], p[1] + 1) if i + k <= len(words)}
        if not at:
            break
    return at


def templates(t: str | None, pairs: list[tuple[str, list]]) -> tuple[str, float]:
    """(labels, score) of a text by trying every template at every word, with the base phrases."""
    w = LICENSE_WORD.findall(ascii_lower(t or ""))
    labels, covered = set(filter(None, licenses(t)[4].split(","))), set()
    for p in PHRASES:
        p = p.split()
        for i in range(len(w) - len(p) + 1):
            if w[i : i + len(p)] == p:
                covered |= set(range(i, i + len(p)))
    for label, parts in pairs:
        for i in range(len(w)):
            if isinstance(parts[0], str) and w[i] != parts[0]:
                continue
            if to := ends(parts, w, {i}):
                labels.add(label)
                covered |= set(range(i, max(to)))
    return ",".join(sorted(labels)), len(covered) / len(w) if w else 0.0


def k_best(text: str | None, pieces: dict[str, tuple[int, float]], byte_ids, byte_score: float, k: int) -> list[tuple[float, tuple[int, ...]]]:
    """The k best segmentations of a whole text, by keeping the k best of every prefix; no cutting into words."""
    mark, own = "\u2581", "\ue000"  # a mark in the text itself is no space mark
    if not text:
        return [(0.0, ())]
    s = mark + text.replace(mark, own).replace(" ", mark)
    longest = max(map(len, pieces))
    best: list[list] = [[(0.0, None, ())]] + [[] for _ in s]
    for i in range(len(s)):
        if i:
            best[i] = sorted(best[i], key=lambda x: -x[0])[:k]
        one = False
        for j in range(i + 1, min(len(s), i + longest) + 1):
            if p := pieces.get(s[i:j]):
                one |= j == i + 1
                best[j] += [(sc + p[1], (i, r), (p[0],)) for r, (sc, _, _) in enumerate(best[i])]
        if not one:
            raw = tuple(byte_ids[b] for b in {mark: " ", own: mark}.get(s[i], s[i]).encode())
            best[i + 1] += [(sc + byte_score * len(raw), (i, r), raw) for r, (sc, _, _) in enumerate(best[i])]
    best[-1] = sorted(best[-1], key=lambda x: -x[0])[:k]
    out = []
    for r in range(len(best[-1])):
        at, ids = (len(s), r), []
        score = best[-1][r][0]
        while at is not None:
            _, before, mine = best[at[0]][at[1]]
            ids = [*mine, *ids]
            at = before
        out.append((score, tuple(ids)))
    return out


# The pipeline ----------------------------------------------------------------------------------

BLANK = " \t\n\x0b\x0c\r"


def quality(rows: list[tuple], min_docs: int = 10) -> list[tuple]:
    """(id, text, source) rows that pass, without lines that more than min_docs different texts of their source hold."""
    key = lambda x: re.sub("[0-9]", "0", re.sub(r"[ \x09-\x0D]+", " ", x.strip(BLANK).lower()))
    texts = {(s or "", t or "") for _, t, s in rows}
    seen: Counter = Counter()
    for s, t in texts:
        seen.update({(s, key(x)) for x in t.split("\n") if x.strip(BLANK)})
    out = []
    for i, t, s in rows:
        w = WORD.findall(t or "")
        grams = Counter(tuple(w[j : j + 5]) for j in range(len(w) - 4))
        again = {j + k for j in range(len(w) - 4) if grams[tuple(w[j : j + 5])] > 1 for k in range(5)}
        if len(w) < 10 or 100 * len(again) > 20 * len(w):
            continue
        lines = (t or "").split("\n")
        cut = [x for x in lines if x.strip(BLANK) and seen[s or "", key(x)] > min_docs]
        gone = sum(len(WORD.findall(x)) for x in cut)
        if cut and (len(w) - gone < 10 or len(w) - gone < 0.3 * len(w)):
            continue
        out.append((i, "\n".join(x for x in lines if x not in cut), s))
    return out


def near_groups(rows: list[tuple], min_sim: float = 0.8, k: int = 5) -> list[tuple]:
    """Of each group of texts tied by a Jaccard of min_sim or more, the row with the smallest id."""
    sets = {}
    for i, t, _ in rows:
        w = WORD.findall(ascii_lower(t or ""))
        n = min(k, len(w))
        sets[i] = {tuple(w[j : j + n]) for j in range(len(w) - n + 1)}  # texts without a word share the empty shingle
    holders = defaultdict(set)
    for i, x in sets.items():
        for g in x:
            holders[g].add(i)
    up = {i: i for i in sets}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for i, x in sets.items():
        common = Counter(j for g in x for j in holders[g] if j > i)
        for j, c in common.items():
            if c >= min_sim * (len(x) + len(sets[j]) - c):
                a, b = find(i), find(j)
                up[max(a, b)] = min(a, b)
    return [r for r in rows if find(r[0]) == r[0]]


def poisson(rows: list[tuple], seed: int = 1) -> list[tuple]:
    """Rows repeated by their draws at equal weights of the sources."""
    size: Counter = Counter()
    for _, t, s in rows:
        size[s or ""] += len((t or "").encode())
    total, out = sum(size.values()), []
    for i, t, s in rows:
        rate = total / len(size) / size[s or ""]
        u = int(hashlib.md5(f"{seed}:copies:{i}:1".encode()).hexdigest()[:13], 16) / 2**52
        n, p = 0, math.exp(-rate)
        c = p
        while c <= u:
            n += 1
            p *= rate / n
            c += p
        out += [(i, t, s)] * n
    return out
