"""Methods: learner, baselines, measures, explanations, relational operators."""
