"""Plain-Python overlap counting."""


def empty(a, bounds):
    return a[0] > a[1] or (a[0] == a[1] and bounds != "[]")


def match(r, s, rb="[]", sb="[]"):
    if empty(r, rb) or empty(s, sb):
        return False
    first = s[0] < r[1] or (s[0] == r[1] and sb[0] == "[" and rb[1] == "]")
    second = r[0] < s[1] or (r[0] == s[1] and rb[0] == "[" and sb[1] == "]")
    return first and second


def counts(rs, ss, rb="[]", sb="[]"):
    return [sum(match(r, s, rb, sb) for s in ss) for r in rs]


def unions(rows):
    out = []
    for a, b in sorted(rows):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out
