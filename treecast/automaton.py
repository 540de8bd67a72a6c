"""One automaton for all paths, with shared prefixes, run along the labels from the root to a node.

It is small (a state for each distinct prefix of steps and the levels kept of it), and a path's match depends on the label path alone. So it runs
once for each distinct label path of the data, not for each node.

Below nested labels a path has very many ways to match, which grow with a power of the depth. Where it is known at which
steps somebody looks, ways that differ at other steps alone are one from the step on at which they meet: the level of a
step that nobody looks at is 0."""

from __future__ import annotations

from treecast.lang.paths import PathExpr


class Place:
    """A label path: the states that are live below it, what ends at it, and the label paths one label longer."""

    __slots__ = ("live", "found", "next", "held")

    def __init__(self, live: list, found: list, held: int = 0) -> None:
        self.live, self.found, self.next = live, found, {}
        #: What this place and those above it hold.
        self.held = held


class Automaton:
    #: Live states and ends that the places hold at most before they are forgotten and made anew; twice what the deepest
    #: label path takes, if that is more, for else each one would begin anew.
    HELD = 1_000_000

    def __init__(self, looked: dict[int, set[int]] | None = None) -> None:
        #: By path: the steps (from 1) that are looked at, besides the last one; None: all steps of all paths. For each
        #: state: those of them that its paths have up to it.
        self.looked = looked
        self.kept: list[set[int]] = [set()]
        #: For each state: child and descendant transitions by label, and the ids of the paths that end there.
        self.child: list[dict[str, int]] = [{}]
        self.desc: list[dict[str, int]] = [{}]
        self.accepts: list[list[int]] = [[]]
        #: Where paths begin, by the steps that are looked at and can stand at several levels: paths that differ in them
        #: share no states, so that none of these keeps more levels than its paths need.
        self.roots: dict[frozenset, int] = {}
        self._top, self._held, self._deepest = None, 0, 0

    @classmethod
    def build(cls, paths: dict[int, PathExpr], looked: dict[int, set[int]] | None = None) -> Automaton:
        out = cls(looked)
        for path_id, path in sorted(paths.items()):
            out.add(path_id, path)
        return out

    def __getstate__(self) -> dict:
        """Without the places, which are made where they are needed."""
        return self.__dict__ | {"_top": None, "_held": 0, "_deepest": 0}

    def place(self) -> Place:
        """The place above all roots, where a message starts."""
        if self._top is None or self._held > max(self.HELD, 2 * self._deepest):
            self._top, self._held = Place([(s, ()) for s in self.roots.values()], []), 0
            self._deepest = 0
        return self._top

    def below(self, place: Place, label: str, level: int) -> Place:
        """The place of a label path and one label more, which stands at a level."""
        if (known := place.next.get(label)) is not None:
            return known
        new = self._moved(place.live, label, level, 0)
        # Nodes further down come later, so the order of levels is that of the nodes at them.
        found = sorted(self._ended(new), key=lambda x: x[1])
        made = place.next[label] = Place(self._stayed(place.live) + new, found)
        own = len(new) + len(found) + len(made.live) // 16  # what stays live is held once, at many places
        made.held = place.held + own
        self._held, self._deepest = self._held + own, max(self._deepest, made.held)
        return made

    def ends(self, labels: list[str]) -> list[tuple[int, tuple[int, ...]]]:
        """The same as run, but label paths that begin alike are matched once up to where they part."""
        here = self.place()
        for level, label in enumerate(labels, 1):
            here = self.below(here, label, level)
        return here.found

    def _moved(self, live: list, label: str, level: int, start: int) -> list:
        """Where live states get by a label."""
        new = []
        for state, at in live:
            near = (at[-1] if at else start) == level - 1
            for moves, fits in ((self.child[state], near), (self.desc[state], True)):
                if fits:
                    for name in (label, "*"):
                        if (to := moves.get(name)) is not None:
                            new.append((to, (*self._seen(at, self.kept[to]), level)))
        return new if self.looked is None else list(dict.fromkeys(new))

    def _stayed(self, live: list) -> list:
        """States that are live further down. One that has only child transitions is over once its next level has passed."""
        if self.looked is None:
            return [x for x in live if self.desc[x[0]]]
        # What stayed before is as it was; so a level more holds no second copy of it.
        stay = [x if not x[1] or not x[1][-1] or len(x[1]) in self.kept[x[0]] else (x[0], self._seen(x[1], self.kept[x[0]])) for x in live if self.desc[x[0]]]
        return list(dict.fromkeys(stay))

    def _ended(self, new: list) -> list:
        if self.looked is None:
            return [(path, at) for state, at in new for path in self.accepts[state]]
        return list(dict.fromkeys((path, (*self._seen(at[:-1], self.looked.get(path, ())), at[-1])) for state, at in new for path in self.accepts[state]))

    def _seen(self, at: tuple[int, ...], steps) -> tuple[int, ...]:
        return at if self.looked is None else tuple([x if i in steps else 0 for i, x in enumerate(at, 1)])

    def add(self, path_id: int, path: PathExpr) -> None:
        self._top = None
        # The last step's level is there when a path ends; further down, only steps before it are of use.
        looked = set() if self.looked is None else self.looked.get(path_id, set()) - {len(path.steps)}
        fixed = next((n for n, step in enumerate(path.steps) if step.axis != "child"), len(path.steps))
        key = frozenset(i for i in looked if i > fixed)
        if key not in self.roots:
            self.roots[key] = self._state() if self.roots else 0
        state = self.roots[key]
        for n, step in enumerate(path.steps, 1):
            moves = self.child if step.axis == "child" else self.desc
            if step.label not in moves[state]:
                moves[state][step.label] = self._state()
            state = moves[state][step.label]
            self.kept[state] |= {i for i in looked if i <= n}
        self.accepts[state].append(path_id)

    def _state(self) -> int:
        self.child.append({})
        self.desc.append({})
        self.accepts.append([])
        self.kept.append(set())
        return len(self.accepts) - 1

    def __len__(self) -> int:
        return len(self.accepts)

    def run(self, labels: list[str], start: int = 0) -> list[tuple[int, tuple[int, ...]]]:
        """(path id, levels of its steps from 1) for every way a path can end at the last label. `start`: the level
        below which the paths begin."""
        live: list[tuple[int, tuple[int, ...]]] = [(s, ()) for s in self.roots.values()]
        found: list[tuple[int, tuple[int, ...]]] = []
        for level in range(start + 1, len(labels) + 1):
            new = self._moved(live, labels[level - 1], level, start)
            if level == len(labels):
                found = self._ended(new)
            live = self._stayed(live) + new
        return sorted(found)

    @classmethod
    def tables(cls, machine: Automaton) -> list[tuple[int, str, str, int]]:
        """(state, axis, label, next state) rows, for joins."""
        return [(s, axis, label, to) for axis, moves in (("child", machine.child), ("desc", machine.desc)) for s, m in enumerate(moves) for label, to in m.items()]

