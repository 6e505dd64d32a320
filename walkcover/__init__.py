"""walkcover: budgeted-walk seed selection on Spark."""
