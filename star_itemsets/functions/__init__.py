"""Column functions: bins, item labels, itemset algebra and tid-lists."""
