"""Level-wise plans: candidates, mining loop, rules, sampling, costs."""
