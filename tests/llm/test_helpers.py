from .conftest import AWKWARD


def text_of(doc_id):
    return next(r[1] for r in AWKWARD if r[0] == doc_id)


def rows_by_id(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}
