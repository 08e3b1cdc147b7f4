"""Training-data operators (tokenising, packing, dedup, filtering, search).

Nothing outside this folder, ``tests/llm`` and ``corpus_pipeline.py`` imports it.
"""
