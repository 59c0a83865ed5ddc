"""Folders and helpers that the tests of the graph engine share."""

import os

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
SMALL, DATA = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def rows(df, *cols):
    return sorted(tuple(r) for r in (df.select(*cols) if cols else df).collect())
