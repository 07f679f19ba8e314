"""SQL of a second engine for regressions on subsets of variables: elimination on centred sums in a recursive query."""

from __future__ import annotations


def _number(e: str, digits: int) -> str:
    return f"CAST(format('{{:.{digits - 1}e}}', CAST({e} AS DOUBLE)) AS DOUBLE) + 0.0"


def centred(source: str, xs: list[str], y: str, where: str = "", ridge: float = 0.0, about: str = "avg") -> str:
    """CTEs t (x0 .., y), mu (a0 .., ay, n) and s (m: sums of products about the mean, y last; `about` 'zero': as they are)."""
    d = len(xs)
    cols = ", ".join(f"CAST({e} AS DOUBLE) AS x{i}" for i, e in enumerate(xs))
    middle = (lambda c: f"avg({c})") if about == "avg" else (lambda c: "CAST(0 AS DOUBLE)")
    means = ", ".join([*(f"{middle(f'x{i}')} AS a{i}" for i in range(d)), f"{middle('y')} AS ay", "count(*) AS n"])
    c = [f"(x{i} - a{i})" for i in range(d)] + ["(y - ay)"]
    cell = lambda i, j: f"sum({c[i]} * {c[j]})" + (f" + {ridge!r}" if i == j < d and ridge else "")
    rows = "[" + ", ".join("[" + ", ".join(cell(i, j) for j in range(d + 1)) + "]" for i in range(d + 1)) + "]"
    return f"t AS (SELECT {cols}, CAST({y} AS DOUBLE) AS y FROM {source} {where}), mu AS (SELECT {means} FROM t), s AS (SELECT {rows} AS m FROM t, mu)"


def subsets(d: int, masks: str | None = None) -> str:
    """CTEs g and subsets(mask, k, m): for each mask its variables are swept out of every other row, y's included."""
    step = (
        f"list_transform(range(1, {d + 2}), lambda r: CASE WHEN r = j + 1 THEN m[j + 1] "
        f"ELSE list_transform(range(1, {d + 2}), lambda q: m[r][q] - m[r][j + 1] * m[j + 1][q] / m[j + 1][j + 1]) END)"
    )
    every = masks or f"SELECT range AS mask FROM range(0, {1 << d})"
    return (
        f"g(mask, j, m) AS (SELECT CAST(mask AS BIGINT), 0, m FROM s, ({every}) UNION ALL SELECT mask, j + 1, CASE WHEN (mask >> j) & 1 = 1 THEN {step} ELSE m END FROM g WHERE j < {d}), "
        f"subsets AS (SELECT mask, CAST(bit_count(mask) AS INTEGER) AS k, m, m[{d + 1}][{d + 1}] AS rss FROM g WHERE j = {d})"
    )


def posterior(source: str, xs: list[str], y: str, where: str = "", c: float | None = None) -> str:
    """A WITH clause that ends in scores(mask, k, rss, n, syy, log_post, probability) of every subset under the g-prior."""
    d, cc = len(xs), "n" if c is None else repr(float(c))
    ground = f"(syy + n * ay * ay) - {cc} / ({cc} + 1.0) * (n * ay * ay + syy - rss)"
    return (
        f"WITH RECURSIVE {centred(source, xs, y, where)}, {subsets(d)}, "
        f"joined AS (SELECT mask, k, rss, CAST(n AS DOUBLE) AS n, ay, s.m[{d + 1}][{d + 1}] AS syy FROM subsets, mu, s), "
        f"valued AS (SELECT mask, k, rss, n, syy, -(k + 1) / 2.0 * ln({cc} + 1.0) - n / 2.0 * ln({ground}) AS log_post FROM joined), "
        "raised AS (SELECT *, exp(log_post - max(log_post) OVER ()) AS e FROM valued), scores AS (SELECT *, e / sum(e) OVER () AS probability FROM raised) "
    )


def chosen(names: list[str], mask: str = "mask") -> str:
    return "array_to_string(list_filter([" + ", ".join(f"CASE WHEN ({mask} >> {j}) & 1 = 1 THEN '{n}' END" for j, n in enumerate(names)) + "], lambda x: x IS NOT NULL), ',')"


def included(with_scores: str, names: list[str]) -> str:
    """(variable, selected): those whose subsets have more than half of the probability."""
    each = " UNION ALL ".join(f"SELECT '{n}' AS variable, sum(CASE WHEN (mask >> {j}) & 1 = 1 THEN probability ELSE 0 END) > 0.5 AS selected FROM scores" for j, n in enumerate(names))
    return with_scores + each


def stepwise(with_scores: str, names: list[str], f_enter: float = 4.0) -> str:
    """(direction, criterion, variables): greedy walks over the scored subsets, the first of equal gains taken."""
    d = len(names)
    full = (1 << d) - 1
    return with_scores.rstrip() + (
        f", steps AS (SELECT a.mask, b.mask AS next, b.k > a.k AS adds, a.n, a.rss AS ra, b.rss AS rb, a.k AS ka, b.k AS kb, a.log_post AS pa, b.log_post AS pb FROM scores a JOIN scores b ON bit_count(xor(a.mask, b.mask)) = 1), "
        "gains AS ("
        "SELECT 'aic' AS criterion, mask, next, adds, (n * ln(ra / n) + 2 * (ka + 1)) - (n * ln(rb / n) + 2 * (kb + 1)) AS gain FROM steps UNION ALL "
        "SELECT 'bic', mask, next, adds, (n * ln(ra / n) + ln(n) * (ka + 1)) - (n * ln(rb / n) + ln(n) * (kb + 1)) FROM steps UNION ALL "
        f"SELECT 'f', mask, next, adds, CASE WHEN adds THEN (ra - rb) / (rb / (n - kb - 1)) - {f_enter} ELSE {f_enter} - (rb - ra) / (ra / (n - ka - 1)) END FROM steps UNION ALL "
        "SELECT 'posterior', mask, next, adds, pb - pa FROM steps), "
        "best AS (SELECT * FROM (SELECT direction, criterion, mask, next, row_number() OVER (PARTITION BY direction, criterion, mask ORDER BY gain DESC, xor(mask, next)) AS i FROM gains, "
        "(VALUES ('forward'), ('backward'), ('both')) AS w(direction) WHERE gain > 1e-12 AND (direction = 'both' OR adds = (direction = 'forward'))) WHERE i = 1), "
        f"walk(direction, criterion, mask, i) AS (SELECT direction, criterion, CASE WHEN direction = 'backward' THEN {full} ELSE 0 END, 0 FROM (SELECT DISTINCT criterion FROM gains), (VALUES ('forward'), ('backward'), ('both')) AS w(direction) "
        f"UNION ALL SELECT walk.direction, walk.criterion, best.next, walk.i + 1 FROM walk JOIN best USING (direction, criterion, mask) WHERE walk.i < {4 * d}) "
        f"SELECT direction, criterion, {chosen(names)} AS variables FROM (SELECT *, row_number() OVER (PARTITION BY direction, criterion ORDER BY i DESC) AS last FROM walk) WHERE last = 1"
    )


def inflation(source: str, names: list[str], xs: list[str], where: str = "", digits: int = 5) -> str:
    """(variable, vif): each variable's sum of squares over what the others leave of it."""
    d = len(xs)
    masks = " UNION ALL ".join(f"SELECT {((1 << d) - 1) ^ (1 << j)} AS mask" for j in range(d))
    each = " UNION ALL ".join(f"SELECT '{n}' AS variable, {_number(f's.m[{j + 1}][{j + 1}] / subsets.m[{j + 1}][{j + 1}]', digits)} AS vif FROM subsets, s WHERE mask = {((1 << d) - 1) ^ (1 << j)}" for j, n in enumerate(names))
    return f"WITH RECURSIVE {centred(source, xs, xs[0], where)}, {subsets(d, masks)} {each}"


def _solved(d: int) -> str:
    """CTEs w and f(b): coefficients by Gauss-Jordan elimination of s."""
    step = (
        f"list_transform(range(1, {d + 1}), lambda r: CASE WHEN r = j + 1 THEN list_transform(m[j + 1], lambda v: v / m[j + 1][j + 1]) "
        f"ELSE list_transform(range(1, {d + 2}), lambda q: m[r][q] - m[r][j + 1] * m[j + 1][q] / m[j + 1][j + 1]) END)"
    )
    return f"w(j, m) AS (SELECT 0, m FROM s UNION ALL SELECT j + 1, {step} FROM w WHERE j < {d}), f AS (SELECT list_transform(range(1, {d + 1}), lambda i: m[i][{d + 1}]) AS b FROM w WHERE j = {d})"


def judged(source: str, xs: list[str], y: str, train: str, test: str, columns: str) -> str:
    """`columns` over n, mse and r2 of the rows of `test` under the model of the rows of `train` (conditions)."""
    d = len(xs)
    rest = " - ".join(["y - ay", *(f"b[{i + 1}] * (x{i} - a{i})" for i in range(d))])
    cols = ", ".join(f"CAST({e} AS DOUBLE) AS x{i}" for i, e in enumerate(xs))
    return (
        f"WITH RECURSIVE {centred(source, xs, y, f'WHERE {train}')}, {_solved(d)}, held AS (SELECT {cols}, CAST({y} AS DOUBLE) AS y FROM {source} WHERE {test}), "
        f"q AS (SELECT count(*) AS n, avg(({rest}) ** 2) AS mse, 1 - sum(({rest}) ** 2) / (var_pop(y) * count(*)) AS r2 FROM held, mu, f) SELECT {columns} FROM q"
    )


def ridged(source: str, names: list[str], xs: list[str], y: str, ridges: list[float], digits: int = 6) -> str:
    d, out = len(xs), []
    for r in ridges:
        b0 = " - ".join(["ay", *(f"b[{i + 1}] * a{i}" for i in range(d))])
        each = [f"SELECT {float(r)!r}::DOUBLE AS ridge, 'intercept' AS variable, {_number(b0, digits)} AS beta FROM f, mu"]
        each += [f"SELECT {float(r)!r}::DOUBLE, '{n}', {_number(f'b[{i + 1}]', digits)} FROM f" for i, n in enumerate(names)]
        out.append(f"SELECT * FROM (WITH RECURSIVE {centred(source, xs, y, ridge=float(r))}, {_solved(d)} {' UNION ALL '.join(each)})")
    return " UNION ALL ".join(out)


def spectrum(source: str, xs: list[str], where: str = "", k: int | None = None, squarings: int = 14) -> str:
    """A WITH clause that ends in spectrum(component, eigenvalue): the leading eigenvalues of the correlation matrix. A
    matrix squared again and again, at a trace of one, becomes the projector of its largest eigenvalue, which is then
    taken out."""
    d = len(xs)
    cells = lambda f: "[" + ", ".join("[" + ", ".join(f(i, j) for j in range(1, d + 1)) + "]" for i in range(1, d + 1)) + "]"
    trace = " + ".join(f"b[{i}][{i}]" for i in range(1, d + 1))
    square = cells(lambda i, j: "(" + " + ".join(f"b[{i}][{q}] * b[{q}][{j}]" for q in range(1, d + 1)) + f") / ({trace}) ** 2")
    out = f"WITH RECURSIVE {centred(source, xs, xs[0], where)}, a1 AS (SELECT {cells(lambda i, j: f'm[{i}][{j}] / sqrt(m[{i}][{i}] * m[{j}][{j}])')} AS a FROM s)"
    for c in range(1, (k or d) + 1):
        value = " + ".join(f"a[{i}][{j}] * b[{j}][{i}]" for i in range(1, d + 1) for j in range(1, d + 1))
        out += f", q{c}(i, b) AS (SELECT 0, a FROM a{c} UNION ALL SELECT i + 1, {square} FROM q{c} WHERE i < {squarings})"
        out += f", p{c} AS (SELECT a, {cells(lambda i, j: f'b[{i}][{j}] / ({trace})')} AS b FROM a{c}, q{c} WHERE i = {squarings}), v{c} AS (SELECT a, b, {value} AS v FROM p{c})"
        out += f", a{c + 1} AS (SELECT {cells(lambda i, j: f'a[{i}][{j}] - v * b[{i}][{j}]')} AS a FROM v{c})"
    each = " UNION ALL ".join(f"SELECT CAST({c} AS INTEGER) AS component, v AS eigenvalue FROM v{c}" for c in range(1, (k or d) + 1))
    return out + f", spectrum AS ({each}) "


def inference(source: str, names: list[str], xs: list[str], y: str, digits: int = 6) -> str:
    """(variable, std_err, t) of each slope: a variable's share that the others leave is one over its entry of the inverse."""
    d = len(xs)
    full = (1 << d) - 1
    masks = " UNION ALL ".join(f"SELECT {m} AS mask" for m in [full, *(full ^ (1 << j) for j in range(d))])
    each = " UNION ALL ".join(
        f"SELECT '{n}' AS variable, {_number(f'sqrt(sigma2 / o.m[{j + 1}][{j + 1}])', digits)} AS std_err, {_number(f'o.m[{j + 1}][{d + 1}] / o.m[{j + 1}][{j + 1}] / sqrt(sigma2 / o.m[{j + 1}][{j + 1}])', digits)} AS t FROM subsets o, noise WHERE o.mask = {full ^ (1 << j)}"
        for j, n in enumerate(names)
    )
    return f"WITH RECURSIVE {centred(source, xs, y)}, {subsets(d, masks)}, noise AS (SELECT rss / (n - {d + 1}) AS sigma2 FROM subsets, mu WHERE mask = {full}) {each}"


def through_origin(source: str, names: list[str], xs: list[str], y: str, digits: int = 6) -> str:
    each = " UNION ALL ".join(f"SELECT '{n}' AS variable, {_number(f'b[{i + 1}]', digits)} AS beta FROM f" for i, n in enumerate(names))
    return f"WITH RECURSIVE {centred(source, xs, y, about='zero')}, {_solved(len(xs))} {each}"
