"""Column functions: hash variates and word segmentation."""
