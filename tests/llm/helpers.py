"""Small document tables with everything that may go wrong, and plain references."""

import random
import re

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def words(text):
    return WORD.findall(text or "")


def prose(seed, n):
    rng = random.Random(seed)
    return " ".join("".join(rng.choice("abcdeéü") for _ in range(rng.randint(2, 7))) for _ in range(n))


def odd_rows():
    """(doc_id, text): null, empty, blank, long, repeated rows, copies, near copies, shared passages, odd signs."""
    base, passage = prose(1, 120), prose(2, 60)
    near = base.split()
    near[40] = "changed"
    rows = [
        (1, None),
        (2, ""),
        (3, " \n\t "),
        (4, base),
        (5, base),
        (6, " ".join(near)),
        (7, base.upper() + " \n"),
        (8, passage + " " + prose(3, 30)),
        (9, prose(4, 30) + "\n" + passage),
        (10, "ein zwei drei"),
        (11, "ein zwei drei"),
        (12, prose(5, 30_000)),
        (13, "x " * 400),
        (14, "日本語 ①ﬁ \u0000 <|endoftext|> ' don't"),
        (15, "same line here\n" * 30 + prose(6, 40)),
        (16, 'token = "f33e61083db5dbdf4bd2369d2f80176e57f7fda2" AKIA' + "Q7" * 10 + " " + prose(7, 30)),
        (None, base),
    ]
    return rows


CLASHES = (
    "n cid key comp length start a b w part rank chunk first copy held lead salt role id sha spans lost state many row dropped "
    "slot bucket bits is_hot _id _slot _bucket _bits _ws _sha _copy _dropped"
).split()


def frame(spark, rows, clash=CLASHES):
    """Documents with extra columns whose names an operator might use inside."""
    data = [(i, t, *range(len(clash))) for i, t in rows]
    return spark.createDataFrame(data, "doc_id long, text string, " + ", ".join(f"{c} int" for c in clash))
