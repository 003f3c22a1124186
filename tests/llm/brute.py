"""Plain versions of the operators, for small inputs."""

import re
from collections import Counter

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def shingles(text, k):
    w = WORD.findall(lower(text or ""))
    if not w:
        return set()
    return {tuple(w)} if len(w) < k else {tuple(w[i : i + k]) for i in range(len(w) - k + 1)}


def components(rows, k, percent):
    """rows of (doc_id, text) -> {(doc_id, text): (n, component)}"""
    sets = [shingles(t, k) for _, t in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    where = {}
    for i, s in enumerate(sets):
        for x in s:
            where.setdefault(x, []).append(i)
    pairs = Counter()
    for hit in where.values():
        for i, a in enumerate(hit):
            for b in hit[i + 1 :]:
                pairs[a, b] += 1
    for (a, b), n in pairs.items():
        if 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
            ra, rb = find(a), find(b)
            root[max(ra, rb)] = min(ra, rb)
    ids = {}
    for i, (d, _) in enumerate(rows):
        ids.setdefault(find(i), []).append(d)
    out = {}
    for i, (d, t) in enumerate(rows):
        known = [x for x in ids[find(i)] if x is not None]
        out[d, t] = (len(sets[i]), (min(known) if known else None) if sets[i] else d)
    return out


def counts(text):
    w = WORD.findall(text or "")
    windows = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    hit = set()
    for i in range(len(w) - 2):
        if windows[tuple(w[i : i + 3])] > 1:
            hit |= {i, i + 1, i + 2}
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    return (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(hit))


def license_base(text, phrases):
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text or ""))
    places = []
    for p, label in phrases.items():
        q = p.split()
        places += [(i, label) for i in range(len(w) - len(q) + 1) if w[i : i + len(q)] == q]
    starts = [i for i, _ in places]
    return (len(w), len(places), min(starts, default=None), max(starts, default=None), ",".join(sorted({x for _, x in places})))


def units(text):
    """(start, end, words, unit) in characters: pieces end after sentence marks and blanks or line ends; six words make a unit."""
    out, start, at, held = [], 0, 0, []
    text = text or ""
    ends = [i for i in range(1, len(text) + 1) if text[i - 1] == "\n" or (text[i - 1] in " \t\r\f\v" and re.search(r"[.!?][ \t\r\f\v\n]+$", text[:i]))]
    # of a run of blanks after a mark, the last one ends the piece
    ends = [e for e in ends if not (e < len(text) and text[e] in " \t\r\f\v\n" and re.search(r"[.!?][ \t\r\f\v\n]+$", text[:e]))]
    for end in [*ends, len(text)]:
        held += WORD.findall(lower(text[at:end]))
        at = end
        if len(held) >= 6 or (held and end == len(text)):
            out.append((start, end, len(held), " ".join(held)))
            start, held = end, []
    return out


def runs(repeats, least):
    """Spans of neighbouring repeats with enough words, and how many units they are."""
    out, n, i = [], 0, 0
    while i < len(repeats):
        j = i
        while j + 1 < len(repeats) and repeats[j + 1][0] == repeats[j][1]:
            j += 1
        if sum(r[2] for r in repeats[i : j + 1]) >= least:
            out.append((repeats[i][0], repeats[j][1]))
            n += j + 1 - i
        i = j + 1
    return out, n


def instance(markup, rnd, keep):
    """A text of the template, with its optional regions or without."""

    def words(m):
        least, most = map(int, m.groups())
        return " ".join(rnd.choice(("Some", "Owner", "2024")) for _ in range(rnd.randint(max(least, keep), most)))

    text = re.sub(r"\[\[(.*?)\]\]", lambda m: rnd.choice(m.group(1).split("|")) if keep else "", markup)
    return " ".join(re.sub(r"<<\w+:(\d+)\.\.(\d+)>>", words, text).split())


def has_template(markup, words):
    """By a regular expression over the words."""

    def plain(x):
        out = []
        for w in x.split():
            if m := re.fullmatch(r"<<\w+:(\d+)\.\.(\d+)>>", w):
                out.append(f"(?:[^ ]+ ){{{m.group(1)},{m.group(2)}}}")
            else:
                out.append(re.escape(w) + " ")
        return "".join(out)

    parts = re.split(r"\[\[(.*?)\]\]", markup)
    pattern = "".join(plain(p) if i % 2 == 0 else "(?:" + "|".join(plain(x) for x in p.split("|")) + ")?" for i, p in enumerate(parts))
    return re.search("(?:^| )" + pattern, " " + " ".join(words) + " ") is not None
