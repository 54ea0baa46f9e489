"""Set expressions: syntax, normal forms, compilation, and the choice of the sketch size."""
