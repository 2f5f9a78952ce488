"""Half-edge plane of a line arrangement in a frame: walk upward for the best tuples, insert and remove lines.

Coordinates are exact fractions. Equal heights are told apart by moving each line up by a hair, more for a
higher id, so that the plane is in general position and ties rank by id.
"""

from __future__ import annotations

from fractions import Fraction

HAIR = 1 << 160


class Corner:
    __slots__ = ("x", "y", "out")

    def __init__(self, x, y):
        self.x, self.y, self.out = x, y, None


class Half:
    """One side of an edge, with its face on the left; boundaries run counterclockwise."""

    __slots__ = ("origin", "twin", "next", "prev", "face", "line")

    def __init__(self, origin, line):
        self.origin, self.line = origin, line
        self.twin = self.next = self.prev = self.face = None


class Face:
    __slots__ = ("edge",)

    def __init__(self):
        self.edge = None


def _link(a: Half, b: Half):
    a.next, b.prev = b, a


class HalfedgePlane:
    """Arrangement of lines (id -> (a, b), a and b not negative) between two abscissas."""

    def __init__(self, lo: Fraction, hi: Fraction, top: int):
        self.lo, self.hi, self.lines = Fraction(lo), Fraction(hi), {}
        y0, y1 = Fraction(-1), Fraction(top) * (self.hi + 1) + 2
        corners = [Corner(self.lo, y0), Corner(self.hi, y0), Corner(self.hi, y1), Corner(self.lo, y1)]
        inner = [Half(c, side) for c, side in zip(corners, ("bottom", "right", "top", "left"))]
        outer = [Half(corners[(i + 1) % 4], h.line) for i, h in enumerate(inner)]
        self.outside, face = Face(), Face()
        for i in range(4):
            _link(inner[i], inner[(i + 1) % 4])
            _link(outer[(i + 1) % 4], outer[i])
            inner[i].twin, outer[i].twin = outer[i], inner[i]
            inner[i].face, outer[i].face = face, self.outside
            corners[i].out = inner[i]
        face.edge, self.outside.edge, self.bottom = inner[0], outer[0], inner[0]
        self.faces, self.n_corners, self.n_edges = {face}, 4, 4
        self.steps = 0  # edges looked at by the last operation

    # --- geometry -----------------------------------------------------
    def _line(self, tuple_id: int, a: int, b: int) -> tuple[Fraction, Fraction]:
        return Fraction(a), Fraction(b) + Fraction(tuple_id + (1 << 70), HAIR)

    @staticmethod
    def _above(c: Corner, line) -> Fraction:
        return c.y - (line[0] * c.x + line[1])

    def _split(self, e: Half, c: Corner) -> Half:
        """Puts c on edge e; returns the part of e that begins at c."""
        t = e.twin
        e2, t2 = Half(c, e.line), Half(c, t.line)
        e2.face, t2.face = e.face, t.face
        _link(e2, e.next), _link(e, e2)
        _link(t2, t.next), _link(t, t2)
        e.twin, t2.twin, e2.twin, t.twin = t2, e, t, e2
        c.out = e2
        self.n_corners += 1
        self.n_edges += 1
        return e2

    def _cross(self, e: Half, line) -> Corner:
        u, v = e.origin, e.twin.origin
        p, q = self._above(u, line), self._above(v, line)
        if p == 0 or q == 0:
            raise ValueError("a line passes through a corner; the hair is too thick or too thin")
        s = p / (p - q)
        return Corner(u.x + s * (v.x - u.x), u.y + s * (v.y - u.y))

    # --- operations ---------------------------------------------------
    def insert(self, tuple_id: int, a: int, b: int) -> int:
        """Adds a line; returns the number of edges walked."""
        line = self._line(tuple_id, a, b)
        self.steps = 0
        e = self._left_edge(line)
        steps = self.steps
        here = self._split(e, self._cross(e, line))  # begins at the new corner, inside the first face
        self.lines[tuple_id] = (a, b)
        while True:
            # Round the face until the line leaves it.
            out = here.next
            steps += 1
            while not self._leaves(out, line, here.origin):
                out, steps = out.next, steps + 1
            far = self._split(out, self._cross(out, line))
            self._connect(here, far, tuple_id)
            if out.line == "right":
                break
            # far.prev is the lower part in the old face; across it lies the next face.
            here = self._across(far)
        self.steps = steps
        return steps

    def _left_edge(self, line) -> Half:
        e = self.bottom.prev  # inside, lowest part of the left side, running downward
        while True:
            if self._above(e.twin.origin, line) < 0 < self._above(e.origin, line):
                return e
            # Upward along the outside of the frame.
            e = e.twin.next.twin if e.twin.next.line == "left" else None
            if e is None:
                raise ValueError("the line enters outside the frame")
            self.steps += 1

    def _leaves(self, e: Half, line, start: Corner) -> bool:
        u, v = e.origin, e.twin.origin
        if u is start or v is start:
            return False
        return (self._above(u, line) < 0) != (self._above(v, line) < 0)

    def _connect(self, here: Half, far: Half, tuple_id: int):
        """An edge from here.origin to far.origin, both on one face, which it cuts in two."""
        old = here.face
        e, t = Half(here.origin, tuple_id), Half(far.origin, tuple_id)
        e.twin, t.twin = t, e
        before_here, before_far = here.prev, far.prev
        _link(before_here, e), _link(e, far)
        _link(before_far, t), _link(t, here)
        new = Face()
        e.face, old.edge = old, e
        f = e.next
        while f is not e:
            f.face, f = old, f.next
        new.edge = t
        f = t
        while True:
            f.face, f = new, f.next
            if f is t:
                break
        self.faces.add(new)
        self.n_edges += 1

    @staticmethod
    def _across(far: Half) -> Half:
        """At the corner just made, the half that begins there in the face on the other side."""
        # The crossed edge was cut in two; the half from the corner on the other side is the twin of the part before it.
        return far.twin.next

    def _out_edges(self, c: Corner) -> list[Half]:
        out, e = [], c.out
        while True:
            out.append(e)
            e = e.prev.twin
            if e is c.out:
                return out

    def clockwise(self, c: Corner) -> list[Half]:
        """Half-edges that begin at a corner, in clockwise order."""
        out, e = [], c.out
        while True:
            out.append(e)
            e = e.twin.next
            if e is c.out:
                return out

    def remove(self, tuple_id: int) -> int:
        """Takes a line out, from its left end on; returns the number of edges walked."""
        a, b = self.lines.pop(tuple_id)
        line, steps = self._line(tuple_id, a, b), 0
        e = self.bottom.prev
        while True:
            steps += 1
            c = e.origin  # upper end of this part of the left side
            if self._above(c, line) == 0:
                break
            e = e.twin.next.twin
        edge = next(h for h in self._out_edges(c) if h.line == tuple_id)
        corners = [edge.origin]
        while edge is not None:
            t, end = edge.twin, edge.twin.origin
            following = next((h for h in self._out_edges(end) if h.line == tuple_id and h is not t), None)
            corners.append(end)
            for c, h, other in ((edge.origin, edge, t), (end, t, edge)):
                if c.out is h:
                    c.out = other.next
            _link(edge.prev, t.next), _link(t.prev, edge.next)
            keep, gone = edge.face, t.face
            keep.edge = edge.prev
            if gone is not keep:
                self.faces.discard(gone)
            f = keep.edge
            while True:
                f.face, f, steps = keep, f.next, steps + 1
                if f is keep.edge:
                    break
            self.n_edges -= 1
            edge = following
        for c in corners:
            self._join(c)
        self.steps = steps
        return steps

    def _join(self, c: Corner):
        """Two edges that meet in a corner of no other become one."""
        e = c.out
        p, t = e.prev, e.twin
        far = t.origin
        # p runs into c, e out of it; their twins the other way.
        _link(p, e.next)
        _link(t.prev, p.twin)
        p.twin.origin = far
        if far.out is t:
            far.out = p.twin
        for h in (p, p.twin):
            h.face.edge = h
        self.n_corners -= 1
        self.n_edges -= 1

    def shoot(self, x: Fraction, k: int) -> tuple[list[int], int]:
        """The k lowest lines at x, lowest first, and the edges walked: out of each face by the edge above."""
        found, steps, edge = [], 0, self.bottom
        x = Fraction(x)
        while len(found) < k:
            start, edge = edge, edge.next
            steps += 1
            # The upper boundary runs to the left; the right one of two edges that meet at x is taken.
            while not (edge.twin.origin.x <= x < edge.origin.x or (x == self.hi and edge.origin.x == x > edge.twin.origin.x)):
                edge, steps = edge.next, steps + 1
                if edge is start:
                    raise ValueError("x lies outside the frame")
            if edge.line == "top":
                break
            found.append(edge.line)
            edge = edge.twin
        self.steps = steps
        return found, steps

    def zone(self, a: int, b: int) -> tuple[int, int]:
        """Number of faces that a line would meet, and their boundary edges and corners in all."""
        line = self._line(-1, a, b)
        met, size = 0, 0
        for f in self.faces:
            below = above = False
            n, e = 0, f.edge
            while True:
                n += 1
                side = self._above(e.origin, line)
                below, above = below or side < 0, above or side > 0
                e = e.next
                if e is f.edge:
                    break
            if below and above:
                met, size = met + 1, size + 2 * n
        return met, size

    def counts(self) -> tuple[int, int, int]:
        """Vertices, edges and inner faces, the frame's included."""
        return self.n_corners, self.n_edges, len(self.faces)

    def check(self):
        """Raises where the structure is not sound."""
        for f in self.faces:
            e = f.edge
            while True:
                assert e.twin.twin is e and e.next.prev is e and e.prev.next is e
                assert e.face is f and e.twin.origin is e.next.origin
                e = e.next
                if e is f.edge:
                    break
        v, e, f = self.counts()
        assert v - e + f == 1, (v, e, f)
        for i in self.lines:
            n = sum(1 for g in self.faces for h in _round(g) if h.line == i)
            assert n >= 2, i


def _round(face: Face) -> list[Half]:
    out, e = [], face.edge
    while True:
        out.append(e)
        e = e.next
        if e is face.edge:
            return out


def build(lines: dict[int, tuple[int, int]], lo: Fraction, hi: Fraction) -> HalfedgePlane:
    plane = HalfedgePlane(lo, hi, max((max(a, b) for a, b in lines.values()), default=1) + 1)
    for i, (a, b) in lines.items():
        plane.insert(i, a, b)
    return plane
