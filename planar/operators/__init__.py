"""Range, nearest and join operators with their baselines."""
