"""The audit in plain Python over lists, quadratic in everything: what the engine is compared with."""

from stopaudit.config import LABEL_KEYS


def grams(text):
    framed = f"  {text.strip().lower()}  "
    return {framed[i : i + 3] for i in range(len(framed) - 2)}


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


class Plain:
    """Objects (id, level, tags, x, y) and members (parent, child, parent level, child level) to verdicts."""

    def __init__(self, objects, members, radius=1000.0, threshold=0.6, merge=0.6, strict=True, exempt=True, split=True):
        self.radius, self.limit, self.bound = radius, int(threshold * 10**6), int(merge * 10**6) * 1000
        tags = {o[0]: o[2] for o in objects}
        area = {}
        for p, c, pl, cl in members:
            if pl == 1 and cl == 0:
                area[c] = min(p, area.get(c, p))
        self.idents = []  # object, label, key, inherited, x, y, area
        for o, level, t, x, y in objects:
            if level == 0:
                own = self._labels(t)
                passed = [(k, v) for k, v in self._labels(tags[area[o]]) if v not in {w for _, w in own}] if o in area else []
                self.idents += [(o, v, k, i, x, y, area.get(o)) for rows, i in ((own, False), (passed, True)) for k, v in rows]
        self.kernel, n = {}, len(self.idents)
        self.sim = {}
        for i in range(n):
            for j in range(i):
                a, b = self.idents[i], self.idents[j]
                d = ((a[4] - b[4]) ** 2 + (a[5] - b[5]) ** 2) ** 0.5
                if d <= radius:
                    self.sim[j, i] = int(self._text(a[1], b[1]) * (1 - d / (4 * radius)) * 10**6 + 0.5)
        self._split(exempt, split)
        self._merge()
        self._judge(strict, exempt, [o[0] for o in objects if o[1] == 0])
        group = {c: p for p, c, pl, _ in members if pl == 2}
        self.moves = {}
        for a in set(area.values()):
            got = [self.verdict[o] for o in area if area[o] == a and o in self.verdict]
            if got and all(v == "MV" for v, _, _ in got) and len({t for _, _, t in got}) == 1:
                self.moves[a] = got[0][2]
        self.groups = group
        self.final = {o: ("OK", None, None) if f in self.moves else (v, f, t) for o, (v, f, t) in self.verdict.items()}

    @staticmethod
    def _labels(tags):
        out = []
        for k in LABEL_KEYS:
            v = (tags.get(k) or "").strip()
            if v and v not in {w for _, w in out}:
                out.append((k, v))
        return out

    def _text(self, a, b):
        key = (a, b) if a < b else (b, a)
        if key not in self.kernel:
            x, y = grams(a), grams(b)
            self.kernel[key] = (2 * len(x & y) / (len(x) + len(y)) + 1 - edit(a, b) / max(len(a), len(b))) / 2
        return self.kernel[key]

    def _split(self, exempt, split):
        first = [f"R{i[6]}" if i[6] is not None else f"O{i[0]}" for i in self.idents]
        alt = [i[2] == "alt_name" for i in self.idents]
        self.first, self.name, self.removed = first, list(first), [False] * len(first)
        for i in range(len(first)) if split else ():
            mates = [j for j in range(len(first)) if j != i and first[j] == first[i]]
            good = {j for j in mates if self.sim.get((min(i, j), max(i, j)), 0) >= self.limit}
            counted = [j for j in mates if not (exempt and alt[j] and j not in good)]
            bad = len(counted) - len(good)
            if counted and 2 * bad >= len(counted):
                self.removed[i] = True
                self.name[i] = f"I{self.idents[i][0]}|{self.idents[i][1]}"

    def _merge(self):
        while True:
            size, total = {}, {}
            for c in self.name:
                size[c] = size.get(c, 0) + 1
            for (i, j), s in self.sim.items():
                a, b = sorted((self.name[i], self.name[j]))
                if a != b:
                    total[a, b] = total.get((a, b), 0) + s
            ranked = sorted((-int(t * 1000 / (size[a] * size[b]) + 0.5), a, b) for (a, b), t in total.items())
            used, moved = set(), {}
            for m, a, b in ranked:
                if -m < self.bound or a in used or b in used:
                    continue
                used |= {a, b}
                x, y = a.startswith("R"), b.startswith("R")
                first = x if x != y else size[a] > size[b] if size[a] != size[b] else (int(a[1:]) <= int(b[1:]) if x else a <= b)
                old, new = (b, a) if first else (a, b)
                moved[old] = new
            if not moved:
                return
            self.name = [moved.get(c, c) for c in self.name]

    def _judge(self, strict, exempt, stops):
        inside = {}
        for c, i in zip(self.name, self.idents, strict=True):
            inside.setdefault(c, set()).add(i[0])
        home = {}
        for f, c, r in zip(self.first, self.name, self.removed, strict=True):
            if not r:
                home[f] = max(c, home.get(f, c))
        self.left = []
        votes = {o: [] for o in stops}
        for i, f, c in zip(self.idents, self.first, self.name, strict=True):
            dest = int(c[1:]) if c.startswith("R") else None
            stays = dest == i[6] if i[6] is not None else c == home.get(f) and len(inside[c]) == 1 and dest is None
            self.left.append(not stays)
            alt = i[2] == "alt_name"
            if not (exempt and alt and not stays):
                votes[i[0]].append(("stay" if stays else "area" if dest is not None else "new" if len(inside[c]) > 1 else "alone", c, dest, i[3], alt, i[6]))
        most = (lambda part, n: 2 * part > n) if strict else (lambda part, n: part > 0 and 2 * part >= n)
        self.verdict = {}
        for o, rows in votes.items():
            n, area = len(rows), rows[0][5] if rows else None
            count = {}
            for kind, c, dest, *_ in rows:
                count[kind, c, dest] = count.get((kind, c, dest), 0) + 1
            best = lambda k: max(((v, c, d) for (kind, c, d), v in count.items() if kind == k), default=(0, "", None))
            outside = sum(v for (k, _, _), v in count.items() if k in ("new", "alone"))
            moved = sum(v for (k, _, _), v in count.items() if k != "stay")
            own = any(k != "stay" and not inherited and not alt for k, _, _, inherited, alt, _ in rows)
            if not moved:
                v = "OK"
            elif area is not None and most(outside, n):
                v = "DL"
            elif most(best("area")[0], n):
                v = "MV" if area is not None else "GR"
            elif most(best("new")[0], n):
                v = "CR"
            else:
                v = "ER" if own else "OK"
            self.verdict[o] = (v, area if v in ("DL", "MV") else None, best("area")[2] if v in ("MV", "GR") else None)


def of(objects, members, **settings):
    """From the engine's tables."""
    rows = [(o.object_id, o.level, o.tags, o.x, o.y) for o in objects.select("object_id", "level", "tags", "x", "y").collect()]
    return Plain(rows, [tuple(m) for m in members.select("parent_id", "child_id", "parent_level", "child_level").collect()], **settings)


def rows_of(verdicts):
    return {r.object_id: (r.verdict, r.from_area, r.to_area) for r in verdicts.collect()}
