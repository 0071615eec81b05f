"""Tensor construction, layout, algebra, training, models, baselines and measures."""
