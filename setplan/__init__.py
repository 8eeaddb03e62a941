"""A planner and engine for frequent-itemset questions over several datasets."""
