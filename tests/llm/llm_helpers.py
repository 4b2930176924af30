"""Rows with every odd case."""


def edge_rows(prose):
    long = prose(30_000, 99)
    return [(1, None), (2, ""), (3, "   "), (4, prose(40, 1)), (5, prose(40, 1)), (5, prose(40, 1)), (6, prose(40, 1).upper()), (None, prose(30, 2)), (7, long), (8, "\x00 odd \ufffd 日本語 🙂 " + prose(10, 4)), (9, "one"), (10, "one two")]
