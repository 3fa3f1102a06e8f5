"""Training-data operators: exact and near de-duplication, repeated passages, token counts and
token files, sampled segmentation, toxicity, source mixing and exact top-k search.

Nothing else in the library imports this subpackage.
"""
