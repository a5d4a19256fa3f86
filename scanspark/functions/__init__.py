"""Column functions: hashed uniforms, scores, sizes and bounds, region geometry."""
