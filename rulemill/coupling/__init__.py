"""Five ways to couple a mining kernel with the engine."""
