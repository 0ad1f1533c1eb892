"""Minibatch drivers with versioned state."""
