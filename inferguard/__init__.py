"""Publishing set-valued data so that no sensitive item can be inferred with confidence."""
