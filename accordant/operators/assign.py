"""Best one-to-one alignment of a sparse table of gains, part by part of its overlap graph."""

from __future__ import annotations

#: Smaller side of a part up to which subsets are enumerated.
SUBSETS = 8


def best_alignment(gain: dict[tuple, float]) -> float:
    """The largest sum of gains with each row and each column used once at most."""
    return sum(part_gain(part) for part in overlap_parts(gain))


def overlap_parts(gain: dict[tuple, float]) -> list[list[tuple]]:
    """Cells (row, column, gain) of each connected part."""
    of_row: dict = {}
    of_col: dict = {}
    for (k, r), g in gain.items():
        of_row.setdefault(k, []).append((k, r, g))
        of_col.setdefault(r, []).append(k)
    seen, parts = set(), []
    for k in of_row:
        if k in seen:
            continue
        seen.add(k)
        stack, cells = [k], []
        while stack:
            for cell in of_row[stack.pop()]:
                cells.append(cell)
                for other in of_col[cell[1]]:
                    if other not in seen:
                        seen.add(other)
                        stack.append(other)
        parts.append(cells)
    return parts


def part_gain(cells: list[tuple]) -> float:
    """The best alignment inside one connected part."""
    if len(cells) == 1:
        return cells[0][2]
    rows, cols = {}, {}
    for k, r, _ in cells:
        rows.setdefault(k, len(rows)), cols.setdefault(r, len(cols))
    table = [(rows[k], cols[r], g) for k, r, g in cells]
    if len(rows) > len(cols):
        table, rows, cols = [(b, a, g) for a, b, g in table], cols, rows
    if len(rows) == 1:
        return max(g for _, _, g in table)
    return _by_subsets(table, len(rows), len(cols)) if len(rows) <= SUBSETS else _by_paths(table, len(rows), len(cols))


def _by_subsets(table: list[tuple], n: int, m: int) -> float:
    """Columns one by one; the best sum for each set of rows used."""
    by_col: list[list] = [[] for _ in range(m)]
    for a, b, g in table:
        by_col[b].append((1 << a, g))
    best = {0: 0.0}
    for column in by_col:
        new = dict(best)
        for used, value in best.items():
            for bit, g in column:
                if not used & bit and value + g > new.get(used | bit, -1.0):
                    new[used | bit] = value + g
        best = new
    return max(best.values())


def _by_paths(table: list[tuple], n: int, m: int) -> float:
    """Shortest augmenting paths with potentials, rows one by one; absent cells gain nothing."""
    size = max(n, m)
    cost = [[0.0] * size for _ in range(n)]
    for a, b, g in table:
        cost[a][b] = -g
    row_price, col_price, owner = [0.0] * n, [0.0] * size, [-1] * size
    for new in range(n):
        slack, via, closed = [float("inf")] * size, [-1] * size, [False] * size
        row, col = new, -1
        while True:
            step, at = float("inf"), -1
            for c in range(size):
                if closed[c]:
                    continue
                reduced = cost[row][c] - row_price[row] - col_price[c]
                if reduced < slack[c]:
                    slack[c], via[c] = reduced, col
                if slack[c] < step:
                    step, at = slack[c], c
            row_price[new] += step
            for c in range(size):
                if closed[c]:
                    row_price[owner[c]] += step
                    col_price[c] -= step
                else:
                    slack[c] -= step
            closed[at], col = True, at
            if owner[at] < 0:
                break
            row = owner[at]
        while col >= 0:
            before = via[col]
            owner[col] = owner[before] if before >= 0 else new
            col = before
    return -sum(cost[owner[c]][c] for c in range(size) if owner[c] >= 0)
