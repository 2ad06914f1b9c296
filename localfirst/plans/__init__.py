"""Query description, rewrite rules, plan splitting, lowering and plan metrics."""
