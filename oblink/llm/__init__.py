"""Operations of a training-data pipeline. Nothing else in the library imports this subpackage."""

import pyarrow as pa

# Python workers live long: what one batch needed goes back to the system before the next operator needs it.
pa.set_memory_pool(pa.system_memory_pool())
