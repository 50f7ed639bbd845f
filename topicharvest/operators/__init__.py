"""Methods of the engine as DataFrame operators."""
