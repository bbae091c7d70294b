"""Workload analysis, augmentation, reduction, clustering, layouts, baselines and measures."""
