"""Where plans are cut, and which strategy a job takes."""
