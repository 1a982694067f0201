"""The three stages of a layer and what surrounds them: selectors, hierarchies, folds, updates, balance, baselines, measures."""
