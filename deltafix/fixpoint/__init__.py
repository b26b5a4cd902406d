"""The fixpoint model: specifications, the loop, scope functions and checks."""
