"""Loss, optimizers, epochs, measures."""
