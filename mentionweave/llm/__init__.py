"""Training-data operators (decontamination, WARC, tokenizers, dedup, classifiers).

Nothing else in ``mentionweave`` imports this subpackage.  Modules are imported
on demand, so that executors load only what a task needs.
"""
