"""Operators for large training corpora. Nothing else in the library imports this package."""


def registry():
    """(queries, oracle SQL) of all operators and of the corpus pipeline."""
    import importlib

    queries, sql = {}, {}
    for name in ("license_scan", "url_filter", "ppm_scoring", "language_id", "decontaminate", "piece_codec", "exact_dedup", "html_text", "repeat_removal", "jaccard_join"):
        module = importlib.import_module(f"{__name__}.{name}")
        queries.update({k: v for k, v in vars(module).items() if k.startswith("op") and k[2].isdigit() and callable(v)})
        sql.update(module.SQL)
    return queries, sql
