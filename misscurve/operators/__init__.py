"""The model, exact depths, samplers, composition, baselines and measures."""
