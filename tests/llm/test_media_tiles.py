"""op8's rows go through the NPY tiles."""

import hashlib

import numpy as np

from grainwise.llm import media


def test_report_holds_the_tiles(spark):
    for size in (5000, 5100):  # an odd and an even number of rows: BMP and P6
        text = "".join(chr(33 + i * i % 90) for i in range(size))
        row = media.media_report(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
        pixels = media.decode(media.text_to_media(text)[1])
        assert pixels.tobytes() == text.encode().ljust(pixels.size)
        small = np.rint(media.area_resize(pixels, 32, 32)).astype(np.uint8)
        want = b"".join(tile for _, _, tile in media.npy_tiles(small, 32))
        assert row["small_sha256"] == hashlib.sha256(want).hexdigest() and row["feature"] == media.difference_hash(pixels)
